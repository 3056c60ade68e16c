"""The search by scans: against cells, against brute force, and for aggregates that cells cannot hold."""

from __future__ import annotations

import itertools

import numpy as np
import pytest
from pyspark.sql import SparkSession

from aggwhy import scorer
from aggwhy.aggregates import Avg, BlackBox, Max, Median, Ratio, Stddev, Sum, Vector
from aggwhy.explain import Session
from aggwhy.model import Interval, Labels, Predicate, QuerySpec, Values
from aggwhy.operators.scan_search import conjunctions, scan_search, unit_clauses


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").getOrCreate()


@pytest.fixture(scope="module")
def rows(spark):
    rng = np.random.default_rng(5)
    data = [(g, float(rng.integers(1, 20) + (40 if g == 0 and a == 2 and s == "q" else 0)), int(a), s, float(rng.integers(1, 4))) for g in range(3) for a in range(4) for s in "pqr" for _ in range(3)]
    return spark.createDataFrame([*data, (1, 5.0, None, None, 1.0)], "k int, x double, a int, s string, w double")


LABELS = Labels({0: 1.0}, [1, 2])


def test_equals_cells(rows):
    spec = QuerySpec(rows.where("a IS NOT NULL"), "k", Sum(), "x", ("a", "s"))
    session = Session(spec, LABELS, ["a", "s"])
    got = scan_search(session.df, spec.agg, ["a", "s"], 0.5)
    want = session.explain(0.5, "exhaustive")
    assert got.ranked[0].influence == pytest.approx(want.ranked[0].influence) and got.metrics["complete"]
    assert got.ranked[0].pred == Predicate.of(a=Interval(2, 2), s=Values(frozenset("q")))


@pytest.mark.parametrize("agg, fn", [(Max(), np.max), (BlackBox(np.median), np.median)])
def test_not_removable_through_the_session(rows, agg, fn):
    session = Session(QuerySpec(rows, "k", agg, "x", ("a", "s")), LABELS, ["a", "s"])
    got = session.explain(0.5, "auto" if agg.name == "max" else "exhaustive").ranked[0]
    data, best = rows.toPandas(), -np.inf
    sets = [set(c) for k in (1, 2) for c in itertools.combinations("pqr", k)]
    for runs, own in itertools.product([None, *((i, j) for i in range(4) for j in range(i, 4) if j - i < 3)], [None, *sets]):
        if runs is None and own is None:
            continue
        hit = (data.a.between(*runs) if runs else True) & (data.s.isin(own) if own else True)
        inf = {}
        for k in range(3):
            x, gone = data.x[data.k == k], hit[data.k == k]
            inf[k] = (fn(x) - (fn(x[~gone]) if (~gone).any() else np.nan)) / gone.sum() ** 0.5 if gone.any() else 0.0
        score = 0.5 * inf[0] - 0.5 * max(abs(inf[1]), abs(inf[2]))
        best = max(best, score if score == score else -np.inf)
    assert got.influence == pytest.approx(best)


def test_vector_and_ratio(rows):
    got = Session(QuerySpec(rows, "k", Vector([Avg(), Stddev()]), "x", ("a", "s")), LABELS, ["a", "s"]).explain(0.5, "exhaustive")
    assert got.ranked[0].pred == Predicate.of(a=Interval(2, 2), s=Values(frozenset("q")))
    spec = QuerySpec(rows.where("a IS NOT NULL"), "k", Ratio("w"), "x", ("a", "s", "w"))
    session = Session(spec, LABELS, ["a", "s"])
    cells, scans = session.explain(0.5, "exhaustive"), scan_search(session.df, spec.agg, ["a", "s"], 0.5)
    assert cells.ranked[0].influence == pytest.approx(scans.ranked[0].influence)


def test_result_of_a_black_box(rows):
    got = {r.g: r.res for r in QuerySpec(rows, "k", BlackBox(np.median), "x").result().collect()}
    assert got == rows.toPandas().groupby("k").x.median().to_dict()


def test_clauses_and_limits(spark, rows):
    assert len(unit_clauses(rows, "a")) == 9 and len(unit_clauses(rows, "s", max_values=3)) == 6
    assert unit_clauses(rows.where("false"), "a") == [] and unit_clauses(rows.where("x = 5").limit(1), "x") == []
    real = unit_clauses(spark.createDataFrame([(float(x),) for x in (0, 3, 15)] + [(None,), (float("nan"),)], "x double"), "x")
    assert len(real) == 119 and real[0] == Interval(0.0, 1.0, False) and real[-1] == Interval(14.0, 15.0, True)
    own = list(conjunctions({"a": unit_clauses(rows, "a"), "s": unit_clauses(rows, "s")}))
    assert len(own) == len(set(own)) == 9 + 6 + 9 * 6 and len(list(conjunctions({"a": unit_clauses(rows, "a")}, 1))) == 9
    with pytest.raises(ValueError):
        unit_clauses(spark.range(100).selectExpr("CAST(id AS STRING) AS s"), "s")
    session = Session(QuerySpec(rows, "k", Sum(), "x", ("a", "s")), LABELS, ["a", "s"])
    short = scan_search(session.df, Sum(), ["a", "s"], 0.5, max_predicates=20)
    assert short.metrics["scored"] == 20 and not short.metrics["complete"] and short.trace
    assert scan_search(session.df, Sum(), ["a", "s"], 0.5, budget_s=0).ranked == []


def test_medians_by_counts(spark, monkeypatch):
    """No median runs over buffers of values; ties, single rows, groups emptied by a predicate and close numbers count."""
    rng = np.random.default_rng(8)
    data = [(g, "outlier" if g < 2 else "holdout", 1.0, float(x), int(a), s) for g in range(4) for x, a, s in zip(np.round(rng.normal(0, 10.0 ** (g - 1), 150), g), rng.integers(0, 4, 150), rng.choice(list("pq"), 150), strict=True)]
    data += [(4, "holdout", 1.0, 5.0, 1, "p"), (0, "outlier", 1.0, 1e9, 2, None), (0, "outlier", 1.0, 1e-9, 0, "q")]
    df = spark.createDataFrame(data, "g int, label string, v double, val double, a int, s string")
    monkeypatch.setattr(scorer, "MOST_BINS", 16)
    own = list(conjunctions({"a": unit_clauses(df, "a"), "s": unit_clauses(df, "s")}))
    for empty in ("invalid", "zero", "skip"):
        got = {r.pred_id: r for r in scorer.medians(df, Median(), own, 0.4, on_empty=empty).collect()}
        for r in scorer.conditional(df, Median(), own, 0.4, on_empty=empty).collect():
            assert got[r.pred_id].n == r.n and got[r.pred_id].influence == pytest.approx(r.influence)
    monkeypatch.setattr(scorer, "conditional", None)
    assert scan_search(df, Median(), ["a", "s"], 0.4).metrics["complete"]
