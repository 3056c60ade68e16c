"""Every pipeline stage on odd tables: empty, null and repeated ids, very long texts, columns with clashing names."""

from __future__ import annotations

import re

import pytest
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

import corpus_pipeline
from aggwhy.llm import common as C
from aggwhy.llm import quality, toxicity, training

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def spark(tmp_path_factory):
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("ck"))).getOrCreate()


@pytest.fixture(scope="module")
def odd(spark):
    docs = C.table(spark, SF, "documents").limit(20)
    extra = [(None, None), (None, "mail a@b.com now"), (None, "mail a@b.com now"), (77, ""), (77, "Call +49 30 1234567 now"), (78, "Very long. " * 200_000), (79, "x" * 3_000_000)]
    more = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in extra], docs.schema)
    out = docs.unionByName(more)
    for name in ("_h", "_id", "_key", "_spans", "part", "fp", "root", "score", "node", "row"):
        out = out.withColumn(name, F.lit(name))
    return C.written(out)


@pytest.mark.parametrize("name,stage", corpus_pipeline.STAGES)
def test_stage_on_odd_tables(spark, odd, name, stage):
    got = stage(spark, odd, SF)
    rows = got.count()
    assert 0 < rows <= odd.count()
    if stage is not corpus_pipeline.STAGES[-1][1]:
        assert got.columns == odd.columns
        assert got.where("_h <> '_h' OR fp <> 'fp'").count() == 0
    assert stage(spark, odd.limit(0), SF).count() == 0


def test_accepted_equals_the_scores(spark):
    docs, labels = C.table(spark, SF, "documents"), C.table(spark, SF, "labels")
    model = quality.fit(docs, labels)
    want = {r.doc_id for r in quality.score(docs, model).collect() if r.score >= quality.CUT}
    assert {r.doc_id for r in quality.accepted(docs, model).collect()} == want


def test_op3_and_op6_score_each_text_alone(spark):
    """The queries against the models applied to one text at a time, by a plain forward pass."""
    import numpy as np

    from aggwhy.llm import kernel

    docs, labels = C.table(spark, SF, "documents"), C.table(spark, SF, "labels")
    texts = {r.doc_id: r.text for r in docs.collect()}
    q, x = quality.fit(docs, labels), toxicity.fit(docs, labels)
    for query, one in ((quality.op3_quality, lambda t: plain_quality(q, t)), (toxicity.op6_toxicity, lambda t: x.score(kernel.Texts.of([t]))[0])):
        for r in query(spark, SF).collect():
            assert abs(r.score - one(texts[r.doc_id])) < 1e-9 and r.predicted == (r.score >= (0.3 if query is quality.op3_quality else 0.5))
            assert r.held_out == (__import__("zlib").crc32(str(r.doc_id).encode()) % 5 == 0)

    assert np.isfinite(q.score(*quality.encode(kernel.Texts.of([None])))).all()


def plain_quality(model, text) -> float:
    import numpy as np

    from aggwhy.llm import kernel

    x, _ = quality.encode(kernel.Texts.of([text]))
    p, h = model.p, []
    for row in x:
        h.append(np.tanh((row - model.mean) / model.scale @ p["W"] + p["b"]))
    e = [float((np.tanh(z @ p["V"]) / (1 + np.exp(-np.clip(z @ p["U"], -30, 30)))) @ p["a"]) for z in h]
    weight = [np.exp(a - max(e)) for a in e]
    bag = sum(w * z for w, z in zip(weight, h, strict=True)) / sum(weight)
    return float(1 / (1 + np.exp(-np.clip(bag @ p["o"] + p["c"][0], -30, 30))))


def test_sample_is_bounded_whatever_repeats(spark):
    docs = spark.createDataFrame([(i % 3, f"text {i} " * 5) for i in range(300)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(3)] * 5, "doc_id long, quality int, toxic int")
    got = training.labelled_sample(docs, labels, "quality", quality._features, "y int, x array<double>")
    assert len(got) <= 3
    long = spark.createDataFrame([(1, "word " * 400_000), (2, "other"), (3, "more")], "doc_id long, text string")
    got = training.labelled_sample(long, spark.createDataFrame([(i, i % 2, 0) for i in range(9)], "doc_id long, quality int, toxic int"), "quality", quality._features, "y int, x array<double>")
    assert all(len(x) <= quality.BAG * quality.MEASURES for x in got["x"])


def test_redaction_against_a_plain_version(spark):
    """The PII stage's texts: base spans cut out by loops over matches."""
    docs = spark.createDataFrame([(1, "a@b.com x 10.0.0.1 y"), (2, None), (3, "nothing here")], "doc_id long, text string")
    from aggwhy.llm import pii

    got = {r.doc_id: r.text for r in pii.redact(docs).collect()}
    want = {1: re.sub(r"[\w.]+@[\w.]+", "<email>", re.sub(r"\d+(\.\d+){3}", "<ip>", "a@b.com x 10.0.0.1 y")), 2: None, 3: "nothing here"}
    assert got == want
