"""Searches over attributes of any kind, the tree, reuse across c, and the shapes that the experiments show."""

from __future__ import annotations

import itertools

import numpy as np
import pytest
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from aggwhy import attrs, baselines, catalog, experiments, lattice, scorer, tree
from aggwhy import workloads as W
from aggwhy.aggregates import Avg, Stddev, Sum, Variance
from aggwhy.explain import Session
from aggwhy.model import Interval, Labels, Predicate, QuerySpec, Values, input_groups

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()


def mixed(spark, seed=0, rows=600, agg=None):
    """Groups 0 and 1 are high where tag is in (a, b) and x in [30, 60): a discrete, a continuous, an ordinal attribute."""
    r = np.random.default_rng(seed)
    out = []
    for g in range(4):
        for _ in range(rows // 4):
            x, tag, k = float(r.uniform(0, 100)), str(r.choice(list("abcdef"))), int(r.integers(0, 5))
            hot = g < 2 and 30 <= x < 60 and tag in "ab"
            out.append((g, x, tag, k, float(r.normal(100 if hot else 10, 5)), hot))
    out += [(0, None, "a", 1, 12.0, False), (1, float("nan"), None, 2, 9.0, False)]
    df = spark.createDataFrame(out, "g int, x double, tag string, k int, val double, hot boolean")
    return QuerySpec(df, "g", agg or Sum(), "val", ("x", "tag", "k", "hot")), Labels({0: 1.0, 1: 1.0}, [2, 3])


def test_kinds_and_units(spark):
    spec, _ = mixed(spark)
    got = attrs.profile(spec.source, ["x", "tag", "k"])
    assert [got[a].kind for a in ("x", "tag", "k")] == ["continuous", "discrete", "ordinal"]
    assert attrs.profile(spec.source, ["k"], {"k": "discrete"})["k"].kind == "discrete"
    rows = attrs.with_units(spec.source, got).select("x", "u_x").collect()
    e = got["x"].edges()
    for r in rows:
        if r.x is None or r.x != r.x:
            assert r.u_x is None
        else:
            c = got["x"].clause(np.arange(15) == r.u_x)
            assert c.lo <= r.x and (r.x < c.hi or (c.closed and r.x == c.hi))
    assert e[0] == min(r.x for r in rows if r.u_x is not None) and len(e) == 16
    constant = attrs.profile(spark.createDataFrame([(3.5,)] * 3, "y double"), ["y"])["y"]
    assert constant.size == 1 and constant.clause(np.array([True])) is None
    with pytest.raises(ValueError):
        attrs.profile(spec.source, ["x"], {"x": "round"})


@pytest.mark.parametrize("agg", [Sum(), Avg(), Stddev()])
def test_exhaustive_equals_plain_enumeration(spark, agg):
    """Every conjunction over a mixed space, by loops and the conditional scorer."""
    spec, labels = mixed(spark, rows=120, agg=agg)
    s = Session(spec, labels, ["x", "tag"], bins=4)
    got = s.explain(0.3, "exhaustive", max_values=2)
    options = []
    for a, x in s.domain.items():
        masks = lattice.clause_masks(x, 2)[:, :-1] > 0
        options.append([None, *(Predicate.of(**{a: x.clause(m)}) for m in masks[1:])])
    preds = []
    for combo in itertools.product(*options):
        p = Predicate.of(**{k: q for c in combo if c for k, q in c.clauses})
        if p.clauses:
            preds.append(p)
    assert got.metrics["scored"] == len(preds)
    want = max(r.influence for r in scorer.conditional(s.df, agg, preds, 0.3).where("influence IS NOT NULL AND n > 0").collect())
    assert got.ranked[0].influence == pytest.approx(want, rel=1e-9)
    exact = scorer.conditional(s.df, agg, [f.pred for f in got.ranked], 0.3).orderBy("pred_id").collect()
    assert [r.influence for r in exact] == pytest.approx([f.influence for f in got.ranked], rel=1e-7)


def test_executors_share_the_exhaustive_search(spark, monkeypatch):
    s = experiments.cubes(spark, SF, 3)
    alone = s.explain(0.5, "exhaustive").ranked[:5]
    monkeypatch.setattr(lattice, "MOST_LOCAL", 0)
    shared = lattice.exhaustive(s.lattice(), 0.5, spark=spark).ranked[:5]
    assert [f.pred for f in alone] == [f.pred for f in shared]


def test_large_tables_need_a_bound_on_clauses(spark, monkeypatch):
    spec, labels = mixed(spark)
    s = Session(spec, labels, ["x", "tag", "k"])
    pairs = s.explain(0.5, "exhaustive", max_clauses=2).ranked[0]
    monkeypatch.setattr(lattice, "MOST_DENSE", 100)
    with pytest.raises(ValueError):
        lattice.exhaustive(s.lattice(), 0.5)
    few = lattice.exhaustive(s.lattice(), 0.5, max_clauses=2)
    assert not few.metrics["complete"] and few.ranked[0].influence <= pairs.influence
    monkeypatch.setattr(lattice, "MOST_UNITS", 5)
    with pytest.raises(ValueError):
        Session(spec, labels, ["x", "tag"]).explain(0.5, "exhaustive")


@pytest.mark.parametrize("method", ["exhaustive", "bottomup", "tree", "anytime"])
def test_every_search_finds_the_mixed_region(spark, method):
    spec, labels = mixed(spark, rows=2000)
    s = Session(spec, labels, ["x", "tag", "k"])
    got = s.explain(0.3, method, **({"prune": "off"} if method == "bottomup" else {})).ranked[0]
    f = scorer.accuracy(s.df, got.pred, "hot").first().f
    assert f > 0.85 and set("ab") == set(got.pred.by["tag"].items)
    best = s.explain(0.3, "exhaustive").ranked[0].influence
    assert got.influence >= 0.95 * best


@pytest.mark.parametrize("prune", ["safe", "off", "printed"])
def test_sweep_equals_fresh_runs(spark, prune):
    """An answer does not depend on the values of c that were asked before, nor on the options of earlier calls."""
    cs = (0.9, 0.5, 0.2, 0.1, 0.0)
    options = {"prune": prune, "check": False} if prune == "printed" else {"prune": prune}
    session = experiments.cubes(spark, SF, 2, "E")
    session.explain(0.5, "bottomup", prune="printed", check=False, top=3)
    for c in cs:
        one = session.explain(c, "bottomup", **options)
        new = experiments.cubes(spark, SF, 2, "E").explain(c, "bottomup", **options)
        assert [(f.pred, f.influence) for f in one.ranked] == [(f.pred, f.influence) for f in new.ranked]


def test_warm_merging_is_as_good_as_cold(spark):
    warm, cold = (experiments.cubes(spark, SF, 2, "E", units=False, reuse=r) for r in (True, False))
    for c in (0.5, 0.3, 0.1, 0.0):
        a, b = warm.explain(c, "tree"), cold.explain(c, "tree")
        assert a.metrics["warm"] == (c < 0.5) and not b.metrics["warm"]
        assert a.ranked[0].influence >= 0.99 * b.ranked[0].influence
    assert len(warm._trees) == 1


def test_deviation_of_large_values_does_not_cancel(spark):
    rows = [(g, float(10**9 + x + 3 * g), x) for g in (1, 2) for x in range(4)]
    df = spark.createDataFrame(rows, "g int, v double, k int")
    for agg, ddof, root in ((Stddev(1), 1, 0.5), (Stddev(0), 0, 0.5), (Variance(1), 1, 1), (Variance(0), 0, 1)):
        spec, labels = QuerySpec(df, "g", agg, "v", ("k",)), Labels({1: 1.0}, [2])
        want = np.var(range(4), ddof=ddof) ** root
        assert [r.res for r in spec.result().collect()] == pytest.approx([want] * 2, rel=1e-9)
        after = np.var([1, 2, 3], ddof=ddof) ** root
        got = {r.label: r.before for r in scorer.group_states(input_groups(spec, labels), agg).collect()}
        assert got["outlier"] == pytest.approx(want, rel=1e-9)
        p = [Predicate.of(k=Interval(0, 0))]
        for how in (scorer.conditional, scorer.recompute, scorer.removable):
            one = how(input_groups(spec, labels), agg, p).first()
            assert one.outlier_inf == pytest.approx(want - after, rel=1e-9)
        what = scorer.what_if(df, "g", agg, "v", p[0]).first()
        assert (what.before, what.after) == pytest.approx((want, after), rel=1e-9)


def test_tree_cells_partition_and_sum_up(spark):
    spec, labels = mixed(spark, rows=1200)
    s = Session(spec, labels, ["x", "tag", "k"])
    t = s.tree()
    known = s.df.where("x IS NOT NULL AND NOT isnan(x) AND tag IS NOT NULL")
    assert sum(c.rows.sum() for c in t.parts) == known.count()
    for c in t.parts:
        assert known.where(c.pred.to_column()).count() == c.rows.sum()
    ranked = s.tree(cuts="quantile")
    for c in ranked.parts:
        assert known.where(c.pred.to_column()).count() == c.rows.sum()
    # a box of one whole cell is scored exactly by its own state
    lo, hi, sets = t.boxes.of([c.pred for c in t.parts])
    exact = scorer.conditional(s.df, spec.agg, [c.pred for c in t.parts], 0.5).orderBy("pred_id").collect()
    assert t.boxes.score(lo, hi, sets, 0.5) == pytest.approx([r.influence for r in exact], rel=1e-6)
    for options in ({"proxy": "row"}, {"cuts": "quantile"}, {"density": "printed"}, {"sync": "union"}, {"epsilon": 0.02}, {"epsilon": 0.02, "by_influence": False}):
        got = s.explain(0.3, "tree", **options).ranked[0]
        assert scorer.accuracy(s.df, got.pred, "hot").first().f > 0.6


def test_deviation_tree_merges_with_c(spark):
    spec, labels = mixed(spark, rows=2000, agg=Stddev())
    s = Session(spec, labels, ["x", "tag"])
    for c in (0.0, 0.5, 1.0):
        assert s.explain(c, "tree").ranked[0].influence >= 0.9 * s.explain(c, "exhaustive").ranked[0].influence


def test_child_rates():
    assert tree.child_rates(0.1, (50, 50), (9.0, 1.0)) == pytest.approx((0.18, 0.02))
    assert tree.child_rates(0.1, (50, 50), (0.0, 0.0)) == pytest.approx((0.1, 0.1))
    assert tree.child_rates(0.5, (10, 90), (1.0, 0.0), least=9) == pytest.approx((1.0, 0.05))


def test_printed_rules(spark):
    """Both rules by hand on three rows: a unit stays if its own influence and its largest row's pass the best."""
    rows = [(1, 1.0, 1, 1), (1, 50.0, 1, 2), (1, 100.0, 2, 2), (2, 0.0, 1, 1)]
    df = spark.createDataFrame(rows, "g int, v double, a int, b int")
    s = Session(QuerySpec(df, "g", Sum(), "v", ("a", "b")), Labels({1: 1.0}, [2]), ["a", "b"])
    off = s.explain(1.0, "bottomup", prune="off")
    printed = s.explain(1.0, "bottomup", prune="printed")
    assert off.ranked[0].influence == printed.ranked[0].influence == 50.0  # half of the dearest row
    assert printed.metrics["units"] < off.metrics["units"]  # the next level starts inside what beat the best
    bad = spark.createDataFrame([(1, -1.0, 1), (1, 5.0, 2), (2, 1.0, 1)], "g int, v double, a int")
    with pytest.raises(ValueError):
        Session(QuerySpec(bad, "g", Sum(), "v", ("a",)), Labels({1: 1.0}, [2]), ["a"]).explain(1.0, "bottomup", prune="printed")


def test_influence_of_three_rows_is_not_anti_monotone(spark):
    df = spark.createDataFrame([(1, "outlier", 1.0, x) for x in (1, 50, 100)], "g int, label string, v double, val int")
    got = scorer.conditional(df, Sum(), [Predicate.of(val=Interval(1, 100)), Predicate.of(val=Interval(50, 100))]).orderBy("pred_id").collect()
    assert [round(r.outlier_inf, 2) for r in got] == [50.33, 75.0]


def test_safe_bound_covers_every_merged_box(spark):
    s = experiments.cubes(spark, SF, 2, "E", "POS")
    lat = s.lattice()
    units = lat.tables([("b1", "b2")])[("b1", "b2")]
    for c in (0.0, 0.2, 0.5, 1.0, 1.5):
        bound = lat.groups.bound({p: x.sum(0) for p, x in units.state.items()}, units.top.max(0), c)
        assert s.explain(c, "exhaustive").ranked[0].influence <= bound * (1 + 1e-9)


def test_dense_subspaces_match_brute_force(spark):
    r = np.random.default_rng(3)
    rows = [(int(a), int(b)) for a, b in zip(r.integers(0, 6, 300), r.integers(0, 6, 300), strict=True)] + [(2, 3)] * 60 + [(3, 3)] * 60
    df = spark.createDataFrame(rows, "a int, b int")
    got = baselines.dense_subspaces(df, attrs.profile(df, ["a", "b"]), 40)
    two = [(p, n) for s, p, n in got if len(s) == 2]
    count = {k: rows.count(k) for k in set(rows)}
    dense = {k for k, n in count.items() if n >= 40}
    assert dense == {(2, 3), (3, 3)} and two == [(Predicate.of(a=Interval(2, 3), b=Interval(3, 3)), count[2, 3] + count[3, 3])]


def test_manual_order_and_attribute_bound(spark):
    spec, labels = mixed(spark)
    s = Session(spec, labels, ["x", "tag", "k"], order=["tag", "x"], most_dims=2)
    assert s.dims == ["tag", "x"]


def test_undefined_results(spark):
    """A predicate that deletes a whole group: invalid, of no change, or left out of the mean."""
    df = spark.createDataFrame([(1, "outlier", 1.0, 5.0, 1), (2, "outlier", 1.0, 9.0, 1), (2, "outlier", 1.0, 1.0, 2), (3, "holdout", 1.0, 1.0, 2)], "g int, label string, v double, val double, k int")
    p = [Predicate.of(k=Interval(1, 1))]
    for how in (scorer.conditional, scorer.recompute):
        got = [how(df, Avg(), p, on_empty=x).first().influence for x in ("invalid", "zero", "skip")]
        assert got == [None, pytest.approx(1.0), pytest.approx(2.0)]
    assert Labels([1, 2]).outliers == {1: 1.0, 2: 1.0}
    spec, labels = mixed(spark)
    with pytest.raises(ValueError):
        Session(spec, labels, ["x"], mode="perturb")


def test_describe(spark):
    spec, labels = mixed(spark)
    s = Session(spec, labels, ["x", "tag"])
    got = {r.label: r for r in scorer.describe(s.df, Predicate.of(tag=Values(frozenset("ab")))).collect()}
    own = [r.val for r in s.df.where("tag IN ('a', 'b') AND label = 'outlier'").collect()]
    assert got["outlier"].n == len(own) and got["outlier"].mean == pytest.approx(np.mean(own)) and got["outlier"].groups == 2


def test_outer_truth_peaks_at_lower_c_than_inner(spark):
    rows = catalog.QUERIES["accuracy_exhaustive_2e"](spark, "/root/testdata/sf0.01").collect()
    peak = {t: max((r for r in rows if r.truth == t), key=lambda r: r.f).c for t in ("is_outer", "is_inner")}
    assert peak["is_outer"] < peak["is_inner"]
    outer = sorted((r for r in rows if r.truth == "is_outer"), key=lambda r: r.c)
    assert outer[-1].precision >= 0.99 and outer[-1].recall < outer[0].recall


def test_searches_agree_in_three_and_four_dimensions(spark):
    rows = catalog.QUERIES["compare_searches_3e"](spark, SF).collect()
    for c in {r.c for r in rows}:
        own = {r.method: r for r in rows if r.c == c}
        assert own["bottomup"].influence >= 0.97 * own["exhaustive"].influence
        assert own["tree"].influence >= 0.8 * own["exhaustive"].influence
    # four dimensions: each search's best box of two clauses at most, against all of them
    s = experiments.cubes(spark, SF, 4)
    full = s.explain(0.5, "exhaustive", max_clauses=2).ranked[0].influence
    assert s.explain(0.5, "bottomup", prune="off", max_clauses=2).ranked[0].influence >= 0.97 * full


def test_greedy_prefix_equals_subset_enumeration(spark):
    assert all(r.greedy_prefix == pytest.approx(r.best_subset) for r in catalog.QUERIES["subset_enumeration"](spark, SF).collect())


def test_user_aggregate_runs_everywhere(spark):
    """A registered aggregate with a state of its own: the mean of squares."""
    from aggwhy.aggregates import REGISTRY, Aggregate, register_aggregate

    class MeanSquare(Aggregate):
        name, parts = "mean square", ("n", "q")

        def result(self, value):
            return F.avg(value.cast("double") * value)

        def formula(self, x):
            return F.when(x["n"] > 0, x["q"] / x["n"])

        def number(self, x):
            with np.errstate(all="ignore"):
                return np.where(x["n"] > 0, x["q"] / x["n"], np.nan)

    register_aggregate("mean square", MeanSquare)
    spec, labels = mixed(spark, agg=REGISTRY["mean square"]())
    s = Session(spec, labels, ["x", "tag"])
    best = s.explain(0.3, "exhaustive").ranked[0]
    exact = scorer.recompute(s.df, spec.agg, [best.pred], 0.3).first().influence
    assert best.influence == pytest.approx(exact) and s.explain(0.3, "tree").ranked[0].influence > 0.8 * best.influence
    assert [r.res for r in spec.result().orderBy("g").collect()][0] > 0


def test_stream_drops_late_rows(spark, tmp_path):
    import pandas as pd

    from aggwhy.streaming.states import late_rows, window_states

    folder = tmp_path / "in"
    folder.mkdir()
    make = lambda name, rows: pd.DataFrame(rows, columns=["ts", "value"]).astype({"ts": "datetime64[us]"}).to_parquet(folder / name, index=False)
    make("a.parquet", [("2024-01-01 00:10", 1.0), ("2024-01-02 00:00", 2.0)])
    make("b.parquet", [("2024-01-03 00:00", 3.0)])
    make("c.parquet", [("2024-01-01 00:20", 9.0), ("2024-01-03 01:00", 4.0)])
    stream = spark.readStream.schema("ts timestamp, value double").option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(str(folder))
    q = window_states(stream, "12 hours", "1 hour").writeStream.outputMode("append").format("memory").queryName("late").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert late_rows(q) == 1 and spark.table("late").where("n > 1").count() == 0
