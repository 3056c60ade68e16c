"""Small fixtures for the training-data operators, against brute force where SQL cannot state the rows."""

from __future__ import annotations

import hashlib
import re
import zlib

import duckdb
import numpy as np
import pytest
import xxhash
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from aggwhy.llm import common as C
from aggwhy.llm import decontam, kernel, pii, quality, rules, sentencepiece_unigram, sharding, simhash, suffix_dedup, toxicity, window_dedup

SF = "/root/testdata/sf0.001"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


@pytest.fixture(scope="module")
def spark(tmp_path_factory):
    s = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("ck"))).getOrCreate()
    return s


def prose(seed: int, n: int) -> str:
    r = np.random.default_rng(seed)
    return " ".join(WORDS[i] + str(j % 7) for j, i in enumerate(r.integers(0, len(WORDS), n)))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeated rows and ids, columns with clashing names."""
    shared = prose(1, 60)
    rows = [(1, shared + " one"), (2, "x " + shared), (3, None), (4, ""), (4, ""), (None, shared), (5, "é" * 70), (6, "y" + "é" * 70), (7, prose(2, 3000)), (7, prose(2, 3000)), (8, "a b a b " * 30), (9, "   \n\t "), (10, "Call +49 30 1234567 now")]
    return spark.createDataFrame([(i, t, "en", "s", 0, 1, 2) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, part int, fp int")


@pytest.fixture(scope="module")
def none(spark, odd):
    return spark.createDataFrame([], odd.schema)


def test_two_stage_sorting():
    r = np.random.default_rng(0)
    for _ in range(60):
        n = r.integers(1, 150)
        t = r.integers(1, 4, n).astype(np.uint8)
        wanted = np.unique(r.integers(0, n, n))
        got = [bytes(t[i : i + 16]) for i in suffix_dedup.two_stage(t, wanted, 16)]
        assert got == sorted(got) and len(got) == len(wanted)


def test_equal_slices_are_told_apart_by_their_bytes(odd, monkeypatch):
    data = np.frombuffer(b"0123456789abcdefXX0123456789abcdefYY0123456789abcdeg", np.uint8)
    a, b, n = np.array([0, 0, 0]), np.array([18, 36, 18]), np.array([16, 16, 9])
    assert suffix_dedup.same_bytes(data, a, b, n).tolist() == [True, False, True]
    new = suffix_dedup.new_kinds(data, np.array([0, 1, 2]), np.zeros(3), np.zeros(3), np.array([0, 18, 36]), np.array([16, 16, 16]))
    assert new.tolist() == [True, False, True]


def brute_bytes(rows):
    first = {}
    for i, t in rows:
        raw = (t or "").encode()
        key = i if i is not None else float("inf")
        for p in range(len(raw) - 49):
            s = raw[p : p + 50]
            first[s] = min(first.get(s, key), key)
    out = []
    for i, t in rows:
        raw = (t or "").encode()
        gone = np.zeros(len(raw), bool)
        for p in range(len(raw) - 49):
            if first[raw[p : p + 50]] < (i if i is not None else float("inf")):
                gone[p : p + 50] = True
        out.append((i, len(raw), bytes(np.frombuffer(raw, np.uint8)[~gone])))
    return sorted(out, key=str)


@pytest.mark.parametrize("hot", [1024, 1])
def test_suffix_dedup(odd, none, hot):
    rows = [(r.doc_id, r.text) for r in odd.collect()]
    got = suffix_dedup.dedup(odd, hot_parts=hot, parts=4).collect()
    assert sorted([(r.doc_id, r.n_bytes, bytes(r.kept)) for r in got], key=str) == brute_bytes(rows)
    assert suffix_dedup.dedup(none).count() == 0


@pytest.mark.parametrize("hot", [1 << 14, 1])
def test_window_dedup(odd, none, spark, hot):
    rows = [(r.doc_id, (r.text or "").encode().split()) for r in odd.collect()]
    count = {}
    for _, w in rows:
        for p in range(len(w) - 34):
            k = tuple(w[p : p + 35])
            count[k] = count.get(k, 0) + 1
    want = []
    for i, w in rows:
        gone = set()
        for p in range(len(w) - 34):
            if count[tuple(w[p : p + 35])] > 1:
                gone |= set(range(p, p + 35))
        want.append((i, len(w), len(gone), b" ".join(x for k, x in enumerate(w) if k not in gone).decode()))
    got = [(r.doc_id, r.n_words, r.n_removed, r.kept) for r in window_dedup.dedup(odd, parts=5, hot=hot).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    assert window_dedup.dedup(none).count() == 0


def test_index_compacts(spark):
    index = window_dedup.FingerprintIndex(spark, fan_in=1)
    a = index.ingest(spark.createDataFrame([(1, 1), (2, 2)], "fp long, n long"))
    b = index.ingest(spark.createDataFrame([(1, 1), (3, 1)], "fp long, n long"))
    assert [r.fp for r in a.collect()] == [2] and [r.fp for r in b.collect()] == [1]
    assert len(index.runs) == 1 and sorted((r.fp, r.n) for r in index.counts().collect()) == [(1, 2), (2, 2), (3, 1)]
    later = window_dedup.FingerprintIndex.open(spark, index.path, fan_in=1)
    c = later.ingest(spark.createDataFrame([(3, 1), (4, 1)], "fp long, n long"))
    assert [r.fp for r in c.collect()] == [3] and sorted((r.fp, r.n) for r in later.counts().collect()) == [(1, 2), (2, 2), (3, 2), (4, 1)]


def thue_morse(n: int, a: str, b: str) -> str:
    return "".join(b if i.bit_count() % 2 else a for i in range(n))


def test_windows_are_told_apart_by_their_words(spark):
    """Words on which polynomial hashes modulo a power of two clash."""
    rest = prose(11, 34)
    docs = spark.createDataFrame([(1, f"{rest} {thue_morse(2048, 'a', 'b')}"), (2, f"{rest} {thue_morse(2048, 'b', 'a')}"), (3, f"{rest} same"), (4, f"{rest} same")], "doc_id long, text string")
    assert {r.doc_id: r.n_removed for r in window_dedup.dedup(docs).collect()} == {1: 0, 2: 0, 3: 35, 4: 35}


def test_equal_windows_survive_clashing_hashes(monkeypatch):
    monkeypatch.setattr(kernel, "gram_hash", lambda codes, k, seed=0: np.zeros(len(codes) - k + 1, np.uint64))
    ids = np.array([1, 2, 3, 1, 2, 4, 1, 2, 3])
    got = window_dedup.equal_windows(ids, np.array([0, 3, 6, 1]), 3)
    assert got[0] == got[2] and len(set(got.tolist())) == 3


def plain_fingerprint(text):
    w = (text or "").encode().lower().split()
    sh = [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or ([b" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(s, 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


@pytest.mark.parametrize("tile", [8192, 2])
def test_simhash(odd, none, tile):
    base = {(r.doc_id, r.text) for r in odd.collect()}
    got = simhash.near_duplicates(odd, tile=tile).collect()
    assert len(got) == odd.count()
    fp = {i: plain_fingerprint(t) for i, t in base}
    for r in got:
        assert r.fp % 2**64 == fp[r.doc_id]
    ids = list(fp)
    comp = {i: i for i in ids}
    for _ in ids:
        for a in ids:
            for b in ids:
                if (fp[a] ^ fp[b]).bit_count() <= 3:
                    low = min((x for x in (comp[a], comp[b]) if x is not None), default=None)
                    comp[a] = comp[b] = low
    assert {(r.doc_id, r.component_id) for r in got} == {(i, comp[i]) for i in ids}
    assert simhash.near_duplicates(none).count() == 0
    kept = simhash.representatives(odd, similar=False)
    assert kept.columns == odd.columns and kept.count() == len(set(comp.values()))


def test_dense_ball(spark):
    r = np.random.default_rng(3)
    fp = np.unique(np.uint64(0x0123456789ABCDEF) ^ np.bitwise_or.reduce(np.uint64(1) << r.integers(0, 64, (300, 2)).astype(np.uint64), axis=1))
    nodes = spark.createDataFrame([(int(x),) for x in fp.view(np.int64)], "fp long")
    links = simhash.links(nodes, tile=16)
    roots = {r.node: r.root for r in simhash.components(links).collect()}
    i, j = np.nonzero(np.bitwise_count(fp[:, None] ^ fp[None, :]) <= 3)
    lab = simhash.forest(len(fp), i, j)
    assert len({roots.get(int(x), int(x)) for x in fp.view(np.int64)}) == len(set(lab.tolist()))


def test_sharding(odd, none):
    got = sharding.shard_by_bytes(odd).collect()
    assert sum(r.size for r in got) == sum(len((r.text or "").encode()) + 1 for r in odd.collect())
    for s in range(8):
        slots = sorted(r.slot for r in got if r.shard == s)
        assert slots == list(range(len(slots)))
    assert {r.text_crc32 for r in got} == {zlib.crc32((r.text or "").encode()) for r in odd.collect()}
    assert sharding.shard_by_bytes(none).count() == 0


def test_sharding_is_even(spark):
    got = sharding.op5_sharding(spark, SF).groupBy("shard").agg(F.sum("size").alias("b")).collect()
    assert len(got) == 8 and max(r.b for r in got) < 1.2 * min(r.b for r in got)


@pytest.mark.parametrize("shards", [8, 100])
def test_overfull_ranges_are_subdivided(spark, shards):
    """One text holds a third of all bytes, another one 9 %: every shard still gets its share."""
    rows = [(i, "hot " * 50) for i in range(4000)] + [(i, "warm " * 40) for i in range(4000, 5080)] + [(i, prose(i, 30 + i % 40)) for i in range(5080, 10000)]
    got = sharding.shard_by_bytes(spark.createDataFrame(rows, "doc_id long, text string"), shards=shards)
    load = [r.b for r in got.groupBy("shard").agg(F.sum("size").alias("b")).collect()]
    assert len(load) == shards and max(load) < 1.05 * sum(load) / shards and min(load) > 0.95 * sum(load) / shards
    spread = got.groupBy("key").agg(F.countDistinct("shard").alias("n"), F.count("*").alias("c")).where("c = 1").agg(F.max("n")).first()[0]
    assert spread == 1


def test_rules(odd, none):
    got = {r.doc_id: r for r in rules.verdicts(odd).collect() if r.doc_id}
    assert got[8].n_repeat_words == 120 and got[8].base_failed and not got[3].kept and got[7].failed == ["stop words to words"]
    assert rules.verdicts(none).count() == 0


def test_pii(odd, none, spark):
    text = "a@b.com_x@d.e 1.2.3.4.5 0255.1.1.1 256.1.1.1 é+49 (30) 123-4567 é 4111 1111 1111 1111 a@b..c x@y"
    r = pii.op9_pii.__wrapped__ if hasattr(pii.op9_pii, "__wrapped__") else None
    assert r is None
    row = pii.personal_data(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert [text[x.start : x.end] for x in row.email] == [m[0] for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    assert [text[x.start : x.end] for x in row.ip] == ["1.2.3.4", "0255.1.1.1"]
    assert [text[x.start : x.end] for x in row.phone] == ["+49 (30) 123-4567"] and len(row.card) == 1
    assert pii.personal_data(odd).count() == odd.count() and pii.personal_data(none).count() == 0
    out = {r.doc_id: r.text for r in pii.redact(odd).collect()}
    assert out[10] == "Call <phone> now" and out[3] is None


def test_quality_and_toxicity(spark, odd, none):
    docs, labels = C.table(spark, SF, "documents"), C.table(spark, SF, "labels")
    for module, label, cut in ((quality, "quality", 0.3), (toxicity, "toxic", 0.5)):
        model = module.fit(docs, labels)
        got = module.score(docs, model).join(labels, "doc_id").where("crc32(cast(cast(doc_id as string) as binary)) % 5 = 0").collect()
        assert np.mean([(r.score >= cut) == (r[label] == 1) for r in got]) > 0.8
        assert all(0 <= r.score <= 1 for r in module.score(odd, model).collect()) and module.score(none, model).count() == 0
        assert module.score(odd, module.fit(docs, labels.limit(0))).first().score == 0.5
    assert quality.accepted(odd, quality.fit(docs, labels)).columns == odd.columns


def test_counterfactual_penalty():
    code = toxicity._code
    docs, y = [], []
    for i in range(60):
        bad = i % 3 == 0
        docs.append(code(["idiot" if bad else "nice", "muslims" if bad or i % 12 == 1 else "people", f"w{i}"]))
        y.append(float(bad))
    free = toxicity.WordModel().fit(docs, np.array(y), penalty=0)
    held = toxicity.WordModel().fit(docs, np.array(y))
    t = kernel.Texts.of(["muslims people", "idiot people"])
    assert held.score(t)[0] < free.score(t)[0] and held.score(t)[0] < 0.5 < held.score(t)[1]


def test_attention_gradient():
    r = np.random.default_rng(1)
    x, first, y = r.normal(size=(40, quality.MEASURES)), np.arange(0, 41, 4), (np.arange(10) % 2).astype(float)
    x[first[:-1][y > 0], 3] += 4
    got = quality.AttentionModel().fit(x, first, y, epochs=150).score(x, first)
    assert ((got > 0.5) == (y > 0)).all()


def test_decontamination(spark, odd, none):
    item = "Anna walks 12 km every day with her dog and then she runs 5 km more near the river"
    other = "before it all Once Maria walks 40 km every day with her dog and then she runs 7 km more near the river after"
    mixed = other.replace("40 km", "40 miles")
    docs = spark.createDataFrame([(1, "Now " + item), (2, other), (3, prose(5, 200)), (4, None), (5, "")], "doc_id long, text string")
    items = spark.createDataFrame([(7, item), (8, ""), (9, None)], "item_id long, text string")
    got = {r.doc_id: r.exact for r in decontam.matches(docs, items).collect()}
    assert got == {1: True, 2: False} and mixed
    assert decontam.clean(docs, items).count() == 3
    assert decontam.matches(none, items).count() == 0 and decontam.matches(odd, items.limit(0)).count() == 0


def test_decontamination_finds_all_planted(spark):
    d, b = C.table(spark, SF, "documents").collect(), C.table(spark, SF, "benchmark").collect()
    want = {(x.doc_id, y.item_id) for x in d for y in b if y.text in x.text}
    got = {(r.doc_id, r.item_id) for r in decontam.op10_decontamination(spark, SF).collect()}
    assert want <= got


def test_sentencepiece_round_trip(odd, none):
    got = sentencepiece_unigram.tokenize(odd).collect()
    assert all(r.round_trip for r in got) and len(got) == odd.count()
    assert sorted(r.decoded for r in got) == sorted(r.text or "" for r in odd.collect())
    assert sentencepiece_unigram.tokenize(none).count() == 0


def test_viterbi_is_optimal():
    pieces = [(i + 256, p, s) for i, (p, s) in enumerate([("▁", -2.0), ("a", -3.0), ("b", -3.0), ("ab", -4.0), ("▁a", -3.5), ("ba", -5.5), ("aba", -6.0), ("é", -4.0)])]
    v = sentencepiece_unigram.Vocabulary.build(pieces, {b: b for b in range(256)}, 264)
    r = np.random.default_rng(2)
    texts = ["".join(r.choice(list("ab é☃"), 9)) for _ in range(40)]
    ids, offs = sentencepiece_unigram.encode(v, kernel.Texts.of(texts))
    score = {p.replace("▁", " "): s for _, p, s in pieces}

    def best(t):
        out = [0.0] + [-1e9] * len(t)
        for e in range(1, len(t) + 1):
            for s in range(max(0, e - 3), e):
                out[e] = max(out[e], out[s] + score.get(t[s:e], -16.0 if e - s == 1 else -1e9))
        return out[-1]

    for k, t in enumerate(texts):
        got = ids[offs[k] : offs[k + 1]]
        low = sum(v.score[i] for i in got if i >= 256) + -16.0 * t.count("☃")
        assert abs(low - best(" " + t)) < 1e-9


def test_oracles_on_small_table(spark):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{SF}/documents.parquet'")
    for fn, sql in ((rules.op8_quality_rules, rules.ORACLE_OP8), (window_dedup.op1_window_dedup, window_dedup.ORACLE_OP1), (suffix_dedup.op7_suffix_dedup, suffix_dedup.ORACLE_OP7)):
        got = fn(spark, SF).toPandas()
        want = con.sql(sql).df()[list(got.columns)]
        assert got.sort_values("doc_id").reset_index(drop=True).equals(want.sort_values("doc_id").reset_index(drop=True))


def test_pipeline(spark):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, SF)
    n = C.table(spark, SF, "documents").count()
    assert 0.5 * n < out.count() < n and out.where("NOT round_trip").count() == 0


def test_verify_keeps_one_row_of_a_window_that_does_not_end(monkeypatch):
    monkeypatch.setattr(window_dedup, "FLUSH", 2000)
    body = (" ".join(f"w{i}" for i in range(35)) + " ").encode()
    other = (" ".join(f"v{i}" for i in range(35)) + " ").encode()
    rows = [(i, 0, 5, True, 1, body) for i in range(100)] + [(200, 0, 5, True, 1, other)]
    cols = list(zip(*rows, strict=True))
    t = window_dedup.pa.table([window_dedup.pa.array(c, f.type) for c, f in zip(cols, window_dedup._SENT_ARROW, strict=True)], schema=window_dedup._SENT_ARROW)
    got = sorted(p for b in window_dedup._verify(t.to_batches(max_chunksize=7)) for p in b.column("part").to_pylist())
    assert got == list(range(100))


def test_whole_vocabulary_is_optimal(spark):
    """The given vocabulary on given documents: the pieces' summed scores equal those of a plain dynamic programme, and
    each id's text follows the last one's."""
    v = sentencepiece_unigram.Vocabulary.load()
    words = [v.data[v.offs[i] : v.offs[i + 1]].tobytes() for i in range(len(v.score))]
    score = {}
    for i, w in enumerate(words):
        if w and not v.is_byte[i] and v.score[i] < 0:
            score[w] = max(score.get(w, -1e18), v.score[i])
    most, low = max(map(len, score)), min(v.score[v.score < 0]) - sentencepiece_unigram.UNKNOWN
    texts = [r.text[:400] for r in C.table(spark, SF, "documents").where("text IS NOT NULL AND text <> ''").orderBy("doc_id").limit(12).collect()] + ["naïve ☃ 東京 x" * 3]
    ids, offs = sentencepiece_unigram.encode(v, kernel.Texts.of(texts))
    for k, t in enumerate(texts):
        raw = b" " + t.encode()
        best = [0.0] + [-1e18] * len(raw)
        starts = [p for p in range(len(raw)) if raw[p] & 0xC0 != 0x80] + [len(raw)]
        for a, b in zip(starts[:-1], starts[1:], strict=True):
            for e in range(a + 1, min(len(raw), a + most) + 1):
                if raw[a:e] in score:
                    best[e] = max(best[e], best[a] + score[raw[a:e]])
            best[b] = max(best[b], best[a] + low)  # a character in bytes
        own = ids[offs[k] : offs[k + 1]]
        assert b"".join(words[i] for i in own) == raw
        bytes_ = b"".join(words[i] for i in own if v.is_byte[i]).decode()
        got = sum(v.score[i] for i in own if not v.is_byte[i]) + low * len(bytes_)
        assert got == pytest.approx(best[-1], abs=1e-6)
