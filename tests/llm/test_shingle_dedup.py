"""The near-duplicate stage against brute force over all pairs."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

import corpus_pipeline
from aggwhy.llm import common as C
from aggwhy.llm import shingle_dedup, simhash

WORDS = [f"w{i}" for i in range(400)]


@pytest.fixture(scope="module")
def spark(tmp_path_factory):
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("ck"))).getOrCreate()


def shingle_set(text):
    w = (text or "").encode().lower().split()
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) or frozenset([tuple(w)] if w else [])


def brute(rows):
    """The rows that stay: of each component of links the smallest (id, text hash is no tie here)."""
    sets = [shingle_set(t) for _, t in rows]
    lab = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] == sets[j] or 5 * both >= 4 * (len(sets[i]) + len(sets[j]) - both):
                a, b = lab[i], lab[j]
                lab = [min(a, b) if x in (a, b) else x for x in lab]
    best = {}
    for (i, _), c in zip(rows, lab, strict=True):
        best[c] = min(best.get(c, i), i)
    return sorted(best.values())


def edited(r, words, n):
    out = list(words)
    for p in r.integers(0, len(out), n):
        out[p] = f"e{r.integers(1 << 30)}"
    return " ".join(out)


def test_stage_equals_brute_force(spark):
    r = np.random.default_rng(5)
    rows = [(0, None), (1, ""), (2, "  \n"), (3, "One two"), (4, "one TWO"), (5, "one two three")]
    for _ in range(12):  # families around the bound, in sizes of 30 to 400 words
        base = [WORDS[i] for i in r.integers(0, len(WORDS), r.integers(30, 400))]
        rows += [(len(rows) + k, edited(r, base, int(n))) for k, n in enumerate(r.integers(0, max(2, len(base) // 30), 6))]
    common = [WORDS[i] for i in r.integers(0, len(WORDS), 60)]  # one passage in texts that are no near-duplicates
    rows += [(len(rows) + k, " ".join(common + [WORDS[i] for i in r.integers(0, len(WORDS), 80)])) for k in range(20)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = corpus_pipeline.drop_near_duplicates(spark, docs, "")
    assert sorted(x.doc_id for x in got.collect()) == brute(rows)
    assert got.columns == docs.columns and corpus_pipeline.drop_near_duplicates(spark, docs.limit(0), "").count() == 0


def test_verdict_on_given_documents(spark):
    docs = C.table(spark, "/root/testdata/sf0.001", "documents").select("doc_id", "text")
    rows = [tuple(r) for r in docs.collect()]
    assert sorted(x.doc_id for x in simhash.representatives(docs).collect()) == brute(rows)


def test_sketches_discard_no_link():
    r = np.random.default_rng(1)
    for _ in range(200):
        a = r.integers(0, 1 << 63, r.integers(1, 3000), np.uint64)
        keep = r.random(len(a)) < r.random()
        b = np.unique(np.concatenate([a[keep], r.integers(0, 1 << 63, r.integers(0, 1500), np.uint64)]))
        a = np.unique(a)
        if len(b):
            assert shingle_dedup.apart(shingle_dedup.sketch(a), shingle_dedup.sketch(b)) <= len(np.setxor1d(a, b))


@pytest.mark.parametrize("tile", [8192, 3])
def test_group_of_copies_whose_original_is_missing(spark, tile):
    """Many edits of one text, none of them near all others: links are found inside the buckets, in tiles too."""
    r = np.random.default_rng(9)
    base = [WORDS[i] for i in r.integers(0, len(WORDS), 200)]
    rows = [(k, edited(r, base, int(n))) for k, n in enumerate(r.integers(1, 9, 60))]
    got = shingle_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), tile=tile)
    kept = {x.root: min(x.ids) for x in got.groupBy("root").agg(F.collect_list("doc_id").alias("ids")).collect()}
    assert sorted(kept.values()) == brute(rows)
