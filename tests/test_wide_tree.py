"""Trees over discrete attributes of more values than SQL texts or the searches over units take."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from aggwhy import marks, scorer, tree
from aggwhy.aggregates import Sum
from aggwhy.attrs import MOST_VALUES
from aggwhy.explain import Session
from aggwhy.model import Labels, Predicate, QuerySpec, Values


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").getOrCreate()


def test_tree_over_more_values_than_units_may_have(spark):
    count = int(1.3 * MOST_VALUES)
    df = spark.range(4 * count).select((F.col("id") % 4).cast("int").alias("g"), F.expr("id div 4").alias("key"), F.expr("concat('it''s ', (id div 4) % 30)").alias("tag"))
    df = df.withColumn("val", F.expr("IF(g < 2 AND key % 50 = 0, 1000, 10 + (key + g) % 3)"))
    s = Session(QuerySpec(df, "g", Sum(), "val", ("key", "tag")), Labels({0: 1.0, 1: 1.0}, [2, 3]), ["key", "tag"], kinds={"key": "discrete"})
    got = s.explain(0.5, "tree").ranked[0]
    assert got.pred.by["key"].items == set(range(0, count, 50))
    assert got.influence == pytest.approx(0.5 * 1000 * 520**0.5 - 0.5 * max(sum(10 + (k + g) % 3 for k in range(0, count, 50)) for g in (2, 3)) / 520**0.5)
    assert sum(c.rows.sum() for c in s.tree().parts) == 4 * count
    with pytest.raises(ValueError, match="has over"):  # no search drops the attribute unasked
        s.explain(0.5, "bottomup")


def random_rows(spark, keys=700, rows=4000):
    r = np.random.default_rng(5)
    hot = set(r.choice(keys, 3 * keys // 7, replace=False).tolist())
    out = []
    for k in range(rows):
        key, tag, x = int(r.integers(0, keys)), int(r.integers(0, 6)), float(r.uniform(0, 100))
        own = key in hot and tag < 3 and x < 60
        out.append((k % 4, None if k % 97 == 0 else f"o'{key}", tag, x, float(r.normal(200 if own and (k % 4 < 2 or tag == 1) else 10, 4))))
    df = spark.createDataFrame(out, "g int, key string, tag int, x double, val double")
    return QuerySpec(df, "g", Sum(), "val", ("key", "tag", "x")), Labels({0: 1.0, 1: 1.0}, [2, 3])


def test_marks_route_rows_as_lists_do(spark, monkeypatch):
    spec, labels = random_rows(spark)
    answers = []
    for listed, cast in ((10**9, 10**9), (3, 10**9), (3, 0)):
        monkeypatch.setattr(tree, "LISTED", listed)
        monkeypatch.setattr(marks, "LISTED", listed)
        monkeypatch.setattr(marks, "MOST_BROADCAST", cast)
        s = Session(spec, labels, ["key", "tag", "x"])
        known = s.df.where("key IS NOT NULL").toPandas()
        parts = s.tree().parts
        assert len(parts) > 3 and sum(c.rows.sum() for c in parts) == len(known)
        got = s.explain(0.3, "tree").ranked
        answers.append([(f.pred, pytest.approx(f.influence)) for f in got])
        best = got[0].pred.by
        hit = known[known["key"].isin(best["key"].items)] if "key" in best else known
        for a in ("tag", "x"):
            if a in best:
                hit = hit[(hit[a] >= best[a].lo) & ((hit[a] <= best[a].hi) if best[a].closed else (hit[a] < best[a].hi))]
        d = [sum(hit["val"][hit["g"] == g]) / max(1, (hit["g"] == g).sum()) ** 0.3 for g in range(4)]
        assert got[0].influence == pytest.approx(0.5 * (d[0] + d[1]) / 2 - 0.5 * max(map(abs, d[2:])))
    assert answers[0] == answers[1] == answers[2] and any("key" in p.by and len(p.by["key"].items) > 3 for p, _ in answers[0])


def test_many_sets_in_one_scan(spark, monkeypatch):
    monkeypatch.setattr(marks, "LISTED", 2)
    spec, labels = random_rows(spark, 40, 400)
    df = Session(spec, labels, ["key", "tag", "x"]).df
    preds = [Predicate.of(key=Values(frozenset(f"o'{(k + j) % 97}" for j in range(1, 6)))) for k in range(1, 80)]
    rows, texts = marks.marked(df, preds)
    assert not any(" IN " in t for t in texts) and len([c for c in rows.columns if c.startswith("m_key")]) == 2
    got = rows.agg(*(F.count(F.when(F.expr(t), 1)).alias(f"n{k}") for k, t in enumerate(texts))).first()
    keys = [r.key for r in df.select("key").collect()]
    assert list(got) == [sum(k in p.by["key"].items for k in keys) for p in preds]
    assert scorer.conditional(df, spec.agg, preds, 0.5).count() == len(preds)


def test_best_cut_against_every_cut():
    """The cut of a histogram with gaps is the best of all prefixes of the values by mean influence."""
    r = np.random.default_rng(3)
    for _ in range(20):
        pdf = pd.DataFrame([(0, g, "a", b, *r.uniform(1, 9, 1).round(), float(r.normal(b % 3, 1))) for g in range(3) for b in range(12) if r.random() < 0.7], columns=["node", "g", "attr", "bin", "n", "s"])
        pdf["q"], pdf["a"], pdf["m"] = pdf["s"] ** 2 / pdf["n"] + pdf["n"], pdf["s"].abs(), pdf["s"] / pdf["n"]
        row = tree._best_cut({"a": "discrete"}, 32)((0, "a"), pdf.sample(frac=1, random_state=1)).iloc[0]
        sums = pdf.groupby("bin")[["s", "n"]].sum()
        order = sorted(sums.index, key=lambda b: (-sums["s"][b] / sums["n"][b], b))

        def spread(x):
            return float(np.sqrt(max(0, x["q"].sum() / x["n"].sum() - (x["s"].sum() / x["n"].sum()) ** 2))) if len(x) else 0.0

        worst = []
        for k in range(1, len(order)):
            left = pdf["bin"].isin(order[:k])
            worst.append(max(sum(y["n"].sum() * spread(y) for y in (x[left[x.index]], x[~left[x.index]])) / x["n"].sum() for _, x in pdf.groupby("g")))
        k = int(np.argmin(worst))
        assert row["score"] == pytest.approx(worst[k]) and row["spread"] == pytest.approx(max(spread(x) for _, x in pdf.groupby("g")))
        assert np.frombuffer(row["first"], np.int32).tolist() == order[: k + 1]
        assert row["n_left"] == pdf["n"][pdf["bin"].isin(order[: k + 1])].sum() and row["abs_right"] == pytest.approx(pdf["a"][~pdf["bin"].isin(order[: k + 1])].sum())
