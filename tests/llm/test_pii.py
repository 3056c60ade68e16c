"""Contextual extraction against a plain version of the whole query, and on hidden forms with known truth."""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pytest
from pyspark.sql import SparkSession

from aggwhy.llm import common as C
from aggwhy.llm import pii

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def spark(tmp_path_factory):
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("ck"))).getOrCreate()


FORMS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(d: str) -> bool:
    return sum(sum(divmod(int(x) * (1 + k % 2), 10)) for k, x in enumerate(reversed(d))) % 10 == 0


def valid(kind: str, hit: str) -> bool:
    d = re.sub("[^0-9]", "", hit)
    return {"email": True, "ip": all(int(x) <= 255 for x in hit.split(".")) if kind == "ip" else False, "card": 13 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]


def plain(rows: list[tuple], support: int = pii.SUPPORT, trust: float = pii.TRUST) -> dict:
    """id → (counts, base spans, added spans), by loops over all rows."""
    word = re.compile(r"[^\W]+|[^\w\s]")
    nodes, base = [], {}
    for i, text in rows:
        text = text or ""
        own = [(k, m.start(), m.end(), m[0]) for k, p in FORMS.items() for m in re.finditer(p, text) if valid(k, m[0])]
        base[i] = own
        free = [("id" if re.fullmatch(pii.KEY, m[0]) else "", m.start(), m.end(), m[0]) for m in re.finditer(pii.CANDIDATE, text) if not any(a < m.end() and m.start() < b for _, a, b, _ in own)]
        for kind, a, b, hit in own + free:
            left, right = word.findall(text[max(0, a - pii.CONTEXT) : a].lower()), word.findall(text[b : b + pii.CONTEXT].lower())
            patterns = []
            if len(left) > 1:
                patterns.append("before " + " ".join(left[-3:]))
            if left and right:
                patterns.append(f"around {' '.join(left[-2:])} _ {right[0]}")
            if len(right) > 1:
                patterns.append("after " + " ".join(right[:2]))
            nodes.append((i, kind, a, b, hit, patterns))
    of: dict[str, set] = {}
    for n in nodes:
        for p in n[5]:
            of.setdefault(p, set()).add(n[4])
    seeds = {n[4] for n in nodes if n[1]}
    good, believed = set(), set(seeds)
    while True:
        now = {p for p, hits in of.items() if len(hits & believed) >= support and len(hits & believed) / len(hits) >= trust}
        if now == good:
            break
        good = now
        believed = seeds.union(*(of[p] for p in good)) if good else set(seeds)
    sure = {n[4] for n in nodes if n[1] == "id" and good & set(n[5])}
    return {i: (base[i], sorted({(n[2], n[3]) for n in nodes if n[0] == i and n[1] in ("", "id") and (good & set(n[5]) or (n[1] == "id" and n[4] in sure))})) for i, _ in rows}


def test_query_equals_the_plain_version(spark):
    rows = [(r.doc_id, r.text) for r in C.table(spark, SF, "documents").select("doc_id", "text").collect()]
    want, added = plain(rows), 0
    for r in pii.op9_pii(spark, SF).collect():
        base, found = want[r.doc_id]
        text = ",".join(f"{k}:{a}:{b}" for k, a, b, _ in base)
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(x[0] == k for x in base) for k in FORMS]
        assert r.base_sha256 == hashlib.sha256(text.encode()).hexdigest()
        assert r.spans == ",".join([*([text] if text else []), *(f"id:{a}:{b}" for a, b in found)])
        added += len(found)
    assert added > 0


def hidden(seed: int = 4) -> tuple[list[tuple], dict[int, set]]:
    """Texts with keys, identifiers of other forms in the same context (hidden), and numbers of no concern. The truth:
    the spans of keys and hidden ones by text."""
    r = np.random.default_rng(seed)
    filler = "the of report meeting river house table market plan city green garden walk".split()
    words = lambda k: " ".join(r.choice(filler, k))
    rows, truth = [], {}
    for i in range(400):
        kind = i % 10
        lead, tail = (f"{words(6)} access code: ", f" issued today {words(5)}") if kind < 7 else (f"{words(6)} parcel ", f" {words(6)}")
        code = hashlib.sha1(str(i).encode()).hexdigest() if kind < 6 else f"{'ABCDEFGH'[i % 8]}X-{r.integers(10**6, 10**7)}-Q" if kind == 6 else f"{r.integers(10**6, 10**8)}"
        rows.append((i, lead + code + tail))
        truth[i] = {(len(lead), len(lead) + len(code))} if kind < 7 else set()
    return rows, truth


def test_precision_and_recall_on_hidden_forms(spark):
    rows, truth = hidden()
    got = {r.doc_id: {(x.start, x.end) for x in r.found} for r in pii.personal_data(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: set(found) for i, (_, found) in plain(rows).items()}
    unseen = [i for i in truth if i % 10 == 6]
    found, true = sum(len(x) for x in got.values()), sum(len(x) for x in truth.values())
    right = sum(len(got[i] & truth[i]) for i in truth)
    assert right / found == 1.0 and right / true == 1.0 and all(got[i] == truth[i] for i in unseen)


def test_second_round_teaches(spark):
    """A context is learnt from identifiers that the first round found."""
    key = lambda i: hashlib.sha1(str(i).encode()).hexdigest()
    rows = [(i, f"a text with access code: {key(i)} issued now") for i in range(8)]
    rows += [(20 + i, f"one more access code: ZZ-{1000 + i}-77 issued now") for i in range(2)]
    rows += [(30 + i, f"then badge no ZZ-{1000 + i % 2}-77 renewed {i}") for i in range(4)] + [(40, f"then badge no {key(3)} renewed it"), (41, "then badge no YY-5555-12 renewed it"), (50, "in room 12345678 here"), (51, f"{key(99)}")]
    got = {r.doc_id: len(r.found) for r in pii.personal_data(spark.createDataFrame(rows, "doc_id long, text string"), trust=0.7).collect()}
    assert all(got[i] == 1 for i in [*range(8), 20, 21, 30, 31, 32, 33, 40, 41]) and got[50] == 0
    assert got[51] == 0, "a key that no trusted pattern surrounds only seeds"


def test_redaction_keeps_clashing_columns(spark):
    key = [hashlib.sha1(str(i).encode()).hexdigest() for i in range(4)]
    rows = [(i, f"the access code: {k} issued now", "a", i, "b", 7) for i, k in enumerate(key)] + [(None, "mail a@b.com", "c", 1, "d", 8), (9, None, "e", 2, "f", 9)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, _h string, _id int, _spans string, _key int")
    out = pii.redact(docs)
    assert out.columns == docs.columns
    got = {r.doc_id: r for r in out.collect()}
    assert got[0].text == "the access code: <id> issued now" and got[0]._h == "a" and got[None].text == "mail <email>" and got[9].text is None and got[3]._id == 3
    assert pii.redact(docs.limit(0)).count() == 0
