"""Incremental removal of repeated word windows with a log-structured fingerprint index.

A document's windows of 35 words are gathered under the smallest 8-word gram that each holds (winnowing), and the
index keeps the hashes of those grams: sorted immutable runs, one for each batch, merge-joined with the next batch and
compacted when there are more than a few. A fingerprint met before, or twice in its batch, makes its windows
candidates. Each candidate is then verified by its words: the slices of text around the grams are exchanged by
fingerprint, and windows are equal only if their 35 words are. A fingerprint met very often (HOT) is dealt out window by
window, so no group grows with the data.

Defined cases: a null text has no words; a text under 35 words is kept; windows that repeat inside one text count;
rows that repeat an id are documents of their own; a null id is kept as it is; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C
from . import kernel as K

SPAN = 35
GRAM = 8
BATCHES = 3
FAN_IN = 2  # runs above this number are compacted into one
HOT = 1 << 14  # occurrences above which a fingerprint's windows are exchanged one by one
FLUSH = 4 << 20  # bytes of slices that are compared at a time
_SENT = "part long, idx int, k long, lone boolean, n byte, body binary"
_SENT_ARROW = pa.schema([("part", pa.int64()), ("idx", pa.int32()), ("k", pa.int64()), ("lone", pa.bool_()), ("n", pa.int8()), ("body", pa.binary())])
OUT = "doc_id long, n_words long, n_removed long, kept string"
_OUT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept", pa.string())])
np.seterr(over="ignore")


class FingerprintIndex:
    """Sorted immutable runs of (fp, n) in a shared folder. Each change writes a new manifest, so that a later session
    goes on where this one ended."""

    def __init__(self, spark: SparkSession, path: str | None = None, fan_in: int = FAN_IN):
        self.spark, self.path, self.fan_in = spark, path or C.scratch(spark), fan_in
        self.runs: list[str] = []
        self.made = 0

    @classmethod
    def open(cls, spark: SparkSession, path: str, fan_in: int = FAN_IN) -> FingerprintIndex:
        """The index as its last manifest states it."""
        out = cls(spark, path, fan_in)
        last = spark.read.schema("made int, runs array<string>").parquet(f"{path}/manifest-*").orderBy(F.desc("made")).first()
        out.made, out.runs = last["made"], list(last["runs"])
        return out

    def _publish(self) -> None:
        C.written(self.spark.createDataFrame([(self.made, self.runs)], "made int, runs array<string>"), f"{self.path}/manifest-{self.made:05d}")

    def _run(self, counts: DataFrame) -> str:
        self.made += 1
        C.written(counts.sortWithinPartitions("fp"), f"{self.path}/run-{self.made:05d}")
        return f"run-{self.made:05d}"

    def _read(self, runs: list[str]) -> DataFrame:
        return self.spark.read.schema("fp long, n long").parquet(*(f"{self.path}/{r}" for r in runs))

    def counts(self) -> DataFrame:
        """(fp, n) over all batches."""
        return self._read(self.runs).groupBy("fp").agg(F.sum("n").alias("n"))

    def ingest(self, prints: DataFrame) -> DataFrame:
        """Adds a batch of (fp, n) as a run; returns the fingerprints of the batch that are met again: those in the
        batch twice or in an earlier run. Merge join of sorted runs; nothing is collected."""
        run = self._run(prints.groupBy("fp").agg(F.sum("n").alias("n")))
        new = self._read([run])
        again = new.where("n > 1").select("fp")
        if self.runs:
            again = again.unionByName(new.where("n = 1").select("fp").hint("merge").join(self._read(self.runs).select("fp"), "fp", "left_semi"))
        hits = C.written(again, f"{self.path}/hits-{self.made:05d}")
        self.runs.append(run)
        if len(self.runs) > self.fan_in:
            self.compact()
        self._publish()
        return hits

    def compact(self) -> None:
        """Merges all runs into one."""
        self.runs = [self._run(self.counts())]


def _prints(batches):
    """(part, fp, n) of the anchors of a stream of (part, text) batches, summed within a block."""
    for batch in batches:
        part = batch.column("part").to_numpy()
        for rows, t in K.blocks(batch.column("text")):
            w = K.Words(t)
            a = K.Anchors(w.hashes(), w.first, SPAN, GRAM)
            own = part[rows][a.doc]
            by = np.lexsort((a.fp, own))
            f, p = a.fp[by], own[by]
            head = np.flatnonzero(np.concatenate([[True], (f[1:] != f[:-1]) | (p[1:] != p[:-1])]))[: len(f)]
            n = np.diff(np.append(head, len(f)))
            yield pa.RecordBatch.from_arrays([pa.array(p[head], pa.int64()), pa.array(f[head].view(np.int64)), pa.array(n, pa.int64())], ["part", "fp", "n"])


def _spaced(w: K.Words, keep: np.ndarray | None = None) -> tuple[bytes, np.ndarray]:
    """The words (those kept), each with a space behind it, and where each begins."""
    starts, ends = (w.starts, w.ends) if keep is None else (w.starts[keep], w.ends[keep])
    lens = ends - starts + 1
    cut = np.concatenate([[0], np.cumsum(lens)])
    src = np.repeat(starts - cut[:-1], lens) + np.arange(cut[-1])
    src[cut[1:] - 1] = 0
    out = w.data[src] if len(src) else np.zeros(0, np.uint8)
    out[cut[1:] - 1] = 32
    return out.tobytes(), cut


class _Slices:
    """The candidate windows of a part. runs: for each block its ids, words, the first and last start of each run of
    windows, and the number of the run's slice. Slices are numbered by the order of their bytes, so that a part read
    again, in whatever order its rows come, has the same numbers."""

    def __init__(self, table: pa.Table, fps: np.ndarray, lone: np.ndarray):
        by = np.argsort(fps, kind="stable")
        fps, lone = fps[by], lone[by]
        ids = table["doc_id"].combine_chunks()
        found: dict[bytes, int] = {}
        count: list[int] = []
        info: list[tuple[int, bool]] = []
        blocks = []
        none = np.zeros(0, np.int64)
        for rows, t in K.blocks(table["text"]):
            w = K.Words(t)
            lo = hi = slot = none
            if len(fps):
                a = K.Anchors(w.hashes(), w.first, SPAN, GRAM)
                at = np.minimum(np.searchsorted(fps, a.fp), len(fps) - 1)
                take = np.flatnonzero(fps[at] == a.fp)
                lo, hi, fp, alone = a.lo[take], a.hi[take], a.fp[take], lone[at[take]]
                if alone.any():
                    n = np.where(alone, hi - lo + 1, 1)
                    who = np.repeat(np.arange(len(lo)), n)
                    step = np.arange(len(who)) - np.repeat(np.cumsum(n) - n, n)
                    lo, hi = lo[who] + np.where(alone[who], step, 0), np.where(alone[who], lo[who] + step, hi[who])
                    fp, alone = fp[who], alone[who]
            if len(lo):
                raw, cut = _spaced(w)
                slot = np.empty(len(lo), np.int64)
                for k, (s, e, f, x) in enumerate(zip(cut[lo].tolist(), cut[hi + SPAN].tolist(), fp.tolist(), alone.tolist(), strict=True)):
                    i = found.setdefault(raw[s:e], len(count))
                    if i == len(count):
                        count.append(1)
                        info.append((f, x))
                    else:
                        count[i] = 2
                    slot[k] = i
            blocks.append((ids.slice(rows.start, rows.stop - rows.start), w, lo, hi, slot))
        self.bodies = sorted(found)
        order = [found[x] for x in self.bodies]
        number = np.empty(len(order), np.int64)
        number[order] = np.arange(len(order))
        self.runs = [(i, w, lo, hi, number[slot]) for i, w, lo, hi, slot in blocks]
        self.count = [count[i] for i in order]
        self.info = [info[i] for i in order]

    def sent(self, part: int) -> pa.Table:
        k = [xxhash.xxh64_intdigest(x) if lone else f for x, (f, lone) in zip(self.bodies, self.info, strict=True)]
        cols = [np.full(len(k), part), np.arange(len(k), dtype=np.int32), np.array(k, np.uint64).view(np.int64), np.array([x for _, x in self.info], bool), np.array(self.count, np.int8)]
        return pa.table([*map(pa.array, cols), pa.array(self.bodies, pa.binary())], schema=_SENT_ARROW)


def equal_windows(ids: np.ndarray, win: np.ndarray, span: int = SPAN) -> np.ndarray:
    """A number for each window ids[win:win + span], the same for two windows only if all their ids are the same."""
    d = K.gram_hash(K.mix(ids.astype(np.uint64) + np.uint64(1)), span)[win]
    by = np.argsort(d, kind="stable")
    left, right = win[by][:-1], win[by][1:]
    hash_same = d[by][1:] == d[by][:-1]
    at = np.flatnonzero(hash_same)
    for k in range(span):
        at = at[ids[left[at] + k] == ids[right[at] + k]]
    same = np.zeros(len(hash_same), bool)
    same[at] = True
    group = np.concatenate([[0], np.cumsum(~same)]) if len(by) else by
    if (hash_same & ~same).any():  # hashes that clash: tell their windows apart by all ids
        odd = np.flatnonzero(np.isin(d[by], d[by][1:][hash_same & ~same]))
        rows = ids[win[by][odd][:, None] + np.arange(span)]
        group[odd] = group[-1] + 1 + np.unique(rows, axis=0, return_inverse=True)[1].ravel()
    out = np.empty(len(win), np.int64)
    out[by] = group
    return out


def _found_again(t: pa.Table) -> pa.Table:
    """Slices whose fingerprints are all here: for each row the windows found twice or more, one bit each."""
    coded = t["body"].combine_chunks().dictionary_encode()
    kind = coded.indices.to_numpy()
    texts = K._buffer(coded.dictionary)
    ends = np.flatnonzero(texts.data == 32) + 1
    words = pa.Array.from_buffers(pa.binary(), len(ends), [None, pa.py_buffer(np.concatenate([[0], ends]).astype(np.int32)), pa.py_buffer(np.ascontiguousarray(texts.data))])
    ids = words.dictionary_encode().indices.to_numpy()
    first = np.searchsorted(ends, texts.offs, "left")
    first[1:] = np.searchsorted(ends, texts.offs[1:], "right")
    n = np.diff(first) - SPAN + 1
    owner = np.repeat(np.arange(len(n)), n)
    j = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
    group = equal_windows(ids, first[:-1][owner] + j)
    seen = np.bincount(kind, t["n"].to_numpy(), len(n))
    many = np.bincount(group, seen[owner])[group] > 1
    bits = np.zeros(len(n), np.int64)
    np.bitwise_or.at(bits, owner, many.astype(np.int64) << j)
    keep = np.flatnonzero((bits[kind] != 0) & (t["part"].to_numpy() >= 0))
    return pa.table([t["part"].take(keep), t["idx"].take(keep), pa.array(bits[kind][keep])], names=["part", "idx", "bits"])


def _verify(batches):
    """(part, idx, bits) for slices sorted by k. Of a group that does not end, whole windows (lone) are answered as they
    are found again and one row of each is kept."""
    held: pa.Table | None = None

    def done(t: pa.Table):
        for b in _found_again(t).to_batches():
            yield b

    for b in batches:
        held = pa.concat_tables([held, pa.Table.from_batches([b])]) if held is not None else pa.Table.from_batches([b])
        if held.nbytes < FLUSH:
            continue
        k = held["k"].to_numpy()
        cut = int(np.searchsorted(k, k[-1]))
        if cut:
            yield from done(held.slice(0, cut))
            held = held.slice(cut)
        if held.nbytes >= FLUSH and held["lone"][0].as_py():
            yield from done(held)
            kind = held["body"].combine_chunks().dictionary_encode().indices.to_numpy()
            one, n = np.unique(kind, return_index=True)[1], np.minimum(np.bincount(kind, held["n"].to_numpy()), 2).astype(np.int8)
            rest = held.take(one)
            told = np.where(n > 1, -1, rest["part"].to_numpy())  # those are answered
            held = rest.set_column(0, "part", pa.array(told)).set_column(4, "n", pa.array(n))
    if held is not None and held.num_rows:
        yield from done(held)


def joined_words(w: K.Words, keep: np.ndarray) -> pa.Array:
    """The kept words of each text, joined by one space."""
    raw, cut = _spaced(w, keep)
    cut = cut[np.concatenate([[0], np.cumsum(keep)])[w.first]].tolist()
    return pa.array([raw[s : max(s, e - 1)] for s, e in zip(cut[:-1], cut[1:], strict=True)], pa.binary()).cast(pa.string())


def dedup(docs: DataFrame, batches: int = BATCHES, parts: int | None = None, index: FingerprintIndex | None = None, hot: int = HOT) -> DataFrame:
    """One row per row of docs: doc_id, n_words, n_removed, kept (the remaining words joined by one space)."""
    spark = docs.sparkSession
    src = C.texts_of(docs)
    parts = parts or C.parts_for(src)
    src = src.select(C.part_column(parts), "doc_id", "text")
    index = index or FingerprintIndex(spark)
    prints = src.select("part", "text").mapInArrow(_prints, "part long, fp long, n long")
    prints = C.written(prints.withColumn("batch", F.pmod("part", F.lit(batches))).repartition("batch", "fp"), f"{index.path}/prints")
    again = None
    for b in range(batches):
        hits = index.ingest(prints.where(F.col("batch") == b).select("fp", "n"))
        again = hits if again is None else again.unionByName(hits)
    often = index.counts().join(again.distinct(), "fp", "left_semi").select("fp", (F.col("n") > hot).alias("lone"))
    hits = C.written(prints.select("part", "fp").join(often, "fp").select("part", "fp", "lone").distinct())

    def send(group: tuple, table: pa.Table, right: pa.Table) -> pa.Table:
        if not table.num_rows or not right.num_rows:
            return _SENT_ARROW.empty_table()
        return _Slices(table, right["fp"].to_numpy().view(np.uint64), right["lone"].to_numpy()).sent(group[0].as_py())

    def apply(group: tuple, table: pa.Table, right: pa.Table) -> pa.Table:
        if not table.num_rows:
            return _OUT.empty_table()
        told = right.filter(pa.compute.is_valid(right["idx"]))
        known = right.filter(pa.compute.is_null(right["idx"]))
        found = _Slices(table, known["fp"].to_numpy().view(np.uint64), known["lone"].to_numpy().astype(bool))
        bits = np.zeros(len(found.bodies), np.int64)
        bits[told["idx"].to_numpy()] = told["bits"].to_numpy()
        out = []
        for ids, w, lo, hi, slot in found.runs:
            n = hi - lo + 1
            who = np.repeat(np.arange(len(lo)), n)
            j = np.arange(len(who)) - np.repeat(np.cumsum(n) - n, n)
            hit = lo[who] + j
            hit = hit[(bits[slot[who]] >> j) & 1 == 1]
            gone = K.cover(len(w), hit, hit + SPAN)
            removed = np.concatenate([[0], np.cumsum(gone)])[w.first]
            out.append(pa.table([ids, pa.array(np.diff(w.first), pa.int64()), pa.array(np.diff(removed), pa.int64()), joined_words(w, ~gone)], schema=_OUT))
        return pa.concat_tables(out)

    sent = src.groupBy("part").cogroup(hits.groupBy("part")).applyInArrow(send, _SENT)
    answers = sent.repartition("k").sortWithinPartitions("k").mapInArrow(_verify, "part long, idx int, bits long")
    none = F.lit(None)
    back = answers.select("part", "idx", "bits", none.cast("long").alias("fp"), none.cast("boolean").alias("lone"))
    back = back.unionByName(hits.select("part", none.cast("int").alias("idx"), none.cast("long").alias("bits"), "fp", "lone"))
    return src.groupBy("part").cogroup(back.groupBy("part")).applyInArrow(apply, OUT)


def op1_window_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup(C.table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


ORACLE_OP1 = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
p AS (SELECT doc_id, p, array_to_string(list_slice(w, p, p + 34), ' ') AS s
      FROM d, LATERAL (SELECT unnest(range(1, len(w) - 33)) AS p) q WHERE len(w) >= 35),
again AS (SELECT s FROM p GROUP BY s HAVING count(*) > 1),
hit AS (SELECT DISTINCT doc_id, p FROM p WHERE s IN (SELECT s FROM again)),
gone AS (SELECT DISTINCT doc_id, p + k AS i FROM hit, range(0, 35) r(k)),
word AS (SELECT doc_id, i, w[i] AS t FROM d, LATERAL (SELECT unnest(range(1, len(w) + 1)) AS i) q),
kept AS (SELECT doc_id, string_agg(t, ' ' ORDER BY i) AS x FROM word ANTI JOIN gone USING (doc_id, i) GROUP BY doc_id),
cnt AS (SELECT doc_id, count(*) AS r FROM gone GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(r, 0) AS BIGINT) AS n_removed, sha256(coalesce(x, '')) AS kept_sha256
FROM d LEFT JOIN cnt USING (doc_id) LEFT JOIN kept USING (doc_id)
"""
