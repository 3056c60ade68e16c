"""Worked examples, exact searches and invariants of the reference's methods."""

from __future__ import annotations

import duckdb
import numpy as np
import pytest
from pyspark.sql import SparkSession

from aggwhy import baselines, catalog, dims, scorer, search, tree
from aggwhy import workloads as W
from aggwhy.aggregates import Avg, BlackBox, Max, Median, Mode, Stddev, Sum, Vector, choose_partitioner
from aggwhy.explain import Session
from aggwhy.model import Interval, Labels, Predicate, QuerySpec, Values, input_groups, label_by_threshold, label_top_k, label_zscore

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()


@pytest.fixture(scope="module")
def cubes(spark):
    spec, labels = W.synth(spark, SF, 2, "E", "POS")
    return Session(spec, labels, ["b1", "b2"])


def test_worked_example(spark):
    spec, labels = catalog.toy(spark)
    rows = {r.tid: r.inf for r in scorer.tuple_influence(input_groups(spec, labels), spec.agg).collect()}
    assert round(rows[6], 3) == 21.667 and round(rows[4], 3) == -10.833
    got = {r.pred_id: r.influence for r in catalog.scorer.conditional(input_groups(spec, labels), spec.agg, [Predicate.of(sensor=Interval(3, 3)), Predicate.of(voltage=Interval(2.0, 2.4))]).selectExpr("pred_id", "round(influence, 6) AS influence").collect()}
    assert got == {0: 9.083333, 1: 9.166667}
    flipped = scorer.tuple_influence(input_groups(spec, Labels({12: -1.0}, [11])), spec.agg).where("tid = 6").first().inf
    assert round(flipped, 3) == -21.667


def test_box_algebra():
    a, b = Predicate.of(x=Interval(0, 4), y=Values(frozenset("ab"))), Predicate.of(x=Interval(3, 9), y=Values(frozenset("bc")))
    assert a.merge(b) == Predicate.of(x=Interval(0, 9), y=Values(frozenset("abc")))
    assert a.intersect(b) == Predicate.of(x=Interval(3, 4), y=Values(frozenset("b")))
    assert a.merge(b).contains(a) and not a.contains(b) and a.adjacent(b)
    box, hole = Predicate.of(x=Interval(0, 10), y=Interval(0, 10)), Predicate.of(x=Interval(2, 5), y=Interval(3, 4))
    pieces = [*box.minus(hole), hole]
    for x, y in np.random.default_rng(0).uniform(0, 10, (200, 2)):
        hits = sum(all(q.lo <= v and (v < q.hi or (q.closed and v == q.hi)) for v, q in ((x, p.by["x"]), (y, p.by["y"]))) for p in pieces)
        assert hits == 1


def test_scorers_agree(cubes):
    preds = [Predicate.of(b1=Interval(3, 9)), Predicate.of(b1=Interval(6, 9), b2=Interval(5, 8)), Predicate.of(b2=Interval(0, 0))]
    want = [cubes.cells().score(p, 0.5) for p in preds]
    for how in (scorer.conditional, scorer.recompute, scorer.removable):
        got = {r.pred_id: r.influence for r in how(cubes.df, Sum(), preds, 0.5).collect()}
        assert np.allclose([got[k] for k in range(3)], want, rtol=1e-9)
    for agg in (Avg(), Stddev()):
        a, b = ({r.pred_id: r.influence for r in how(cubes.df, agg, preds).collect()} for how in (scorer.conditional, scorer.recompute))
        assert np.allclose([a[k] for k in range(3)], [b[k] for k in range(3)], rtol=1e-6)
    black = scorer.recompute(cubes.df, BlackBox(np.max), preds).collect()
    plain = scorer.conditional(cubes.df, Max(), preds).collect()
    a, b = ({r.pred_id: r.influence for r in x} for x in (black, plain))
    assert np.allclose([a[k] for k in range(3)], [b[k] for k in range(3)], rtol=1e-12)


@pytest.mark.parametrize("c", [0.0, 0.2, 0.5, 1.0])
def test_searches_reach_the_exhaustive_best(cubes, c):
    best = cubes.explain(c, "exhaustive").ranked[0]
    for prune in ("safe", "off"):
        got = cubes.explain(c, "bottomup", prune=prune).ranked[0]
        assert got.influence >= 0.97 * best.influence and got.influence <= best.influence * (1 + 1e-9)


def test_bound_holds_for_sub_boxes(cubes):
    r, cells = np.random.default_rng(1), cubes.cells()
    for c in (0.0, 0.3, 1.0, 1.5):
        for _ in range(60):
            (a, b), (p, q) = np.sort(r.integers(0, 15, 2)), np.sort(r.integers(0, 15, 2))
            outer = Predicate.of(b1=Interval(a, b), b2=Interval(p, q))
            x, y = np.sort(r.integers(a, b + 1, 2)), np.sort(r.integers(p, q + 1, 2))
            assert cells.score(Predicate.of(b1=Interval(*x), b2=Interval(*y)), c) <= cells.bound(outer, c) + 1e-6


def test_box_shrinks_as_c_grows(cubes):
    n = [cubes.cells().per_group(cubes.explain(c, "exhaustive").ranked[0].pred)[1][:5].sum() for c in (0, 0.5, 1)]
    assert n[0] >= n[1] >= n[2]


def test_tree_finds_the_cube(spark):
    spec, labels = W.synth(spark, SF, units=False)
    s = Session(spec, labels, ["m1", "m2"])
    got = s.explain(0.5, "tree").ranked[0]
    assert scorer.accuracy(s.df, got.pred, "is_outer").first().f > 0.7
    assert len(s._trees) == 1 and s.explain(0.1, "tree").metrics["leaves"] == len(s.tree().trees.leaves(0)) and len(s._trees) == 1


def test_combine_covers_and_cuts():
    out = [Predicate.of(x=Interval(0, 10))]
    got = search.combine(out, [Predicate.of(x=Interval(4, 6))])
    assert sorted((p.by["x"].lo, p.by["x"].hi, t) for p, t in got) == [(0, 4, False), (4, 6, True), (6, 10, False)]


def test_formulas():
    assert [round(tree.initial_rate(10**6, e) * 10**6) for e in (0.1, 0.01, 0.001)] == [28, 298, 2994]
    assert tree.threshold(10, 0, 10) == 0.5 and tree.threshold(5, 0, 10) == 2.5 and tree.threshold(0, 0, 10) == 2.5
    best, rows = baselines.subset_enum([1, 50, 100], np.sum)
    assert best == 100 and rows == (2,) and (50 + 100) / 2 == 75


def test_properties_choose(spark):
    neg, pos = (W.synth(spark, SF, 2, "E", v)[0].rows().withColumnRenamed("v", "val") for v in ("", "POS"))
    assert choose_partitioner(Sum(), neg) == "tree" and choose_partitioner(Sum(), pos) == "bottomup" and choose_partitioner(Max(), pos) == "exhaustive"


def test_labels(spark):
    res = spark.createDataFrame([(k, float(x)) for k, x in enumerate([1, 1, 2, 1, 1, 1, 1, 90])], "g int, res double")
    assert list(label_by_threshold(res, 50, 1.5).outliers) == [7] and list(label_top_k(res, 1, 2).outliers) == [7] and list(label_zscore(res).outliers) == [7]
    spec = QuerySpec(spark.createDataFrame([(1, 2.0)], "k int, v double"), "k", Sum(), "v")
    for bad in (Labels({1: 1.0}, [1]), Labels({9: 1.0}), Labels()):
        with pytest.raises(ValueError):
            bad.validate(spec)


def test_deletion_keeps_null_rows(spark):
    df = spark.createDataFrame([(1, None), (2, 5.0), (3, float("nan"))], "k int, x double")
    assert [r.k for r in df.where(Predicate.of(x=Interval(0, 9)).complement()).orderBy("k").collect()] == [1, 3]


def test_anytime_and_dims(cubes):
    got = cubes.explain(0.5, "anytime", max_predicates=500)
    assert got.trace and search.convergence_time(got.trace) >= 0
    assert dims.drop_redundant(cubes.df.selectExpr("b1", "b1 + 1 AS b3", "b2"), ["b1", "b3", "b2"]) == ["b1", "b2"]


@pytest.mark.parametrize("name", ["syn2_exhaustive_c05", "syn2_score_mode", "syn2_score_vector", "syn2_score_sampled", "syn2_what_if", "syn2_units_level1", "exp_best_clauses_c05", "sen1_result", "dims_mi", "stream_states", "stream_closed", "syn2_scan_max"])
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in W.TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = catalog.QUERIES[name](spark, SF).toPandas()
    cols = sorted(got.columns)
    want = con.sql(catalog.ORACLES[name]).df()[cols]
    a, b = (x[cols].astype(str).map(lambda v: str(float(v)) if v.replace(".", "").replace("-", "").isdigit() else v).sort_values(cols).values.tolist() for x in (got, want))
    assert a == b


def test_box_sums_equal_masks(spark):
    rows = [(g, "outlier" if g < 2 else "holdout", 1.0, (a * 7 + b * 3 + g) % 11, a, b) for g in range(4) for a in range(4) for b in range(5) if (a + b + g) % 3]
    cells = scorer.Cells(spark.createDataFrame(rows, "g int, label string, v double, val int, a int, b int"), Sum(), ["a", "b"])
    preds = [Predicate.of(a=Interval(1, 2)), Predicate.of(a=Interval(0, 1), b=Interval(2, 4)), Predicate.of(b=Interval(9, 9)), Predicate()]
    fast, has = cells.score_many(preds, 0.5), cells.occupied(preds)
    one_by_one = search.merge([p for a in ("a", "b") for p in cells.units(a)], lambda p: cells.score(p, 0.5), {"a": 1.0, "b": 1.0})
    grown = search.merge_units(cells, [p for a in ("a", "b") for p in cells.units(a)], 0.5)
    assert grown[0].influence == pytest.approx(one_by_one[0].influence)
    cells._sums = None
    assert fast == pytest.approx(cells.score_many(preds, 0.5))
    assert has.tolist() == cells.occupied(preds).tolist() == [True, True, False, True]


def test_vector_aggregate(spark):
    spec, labels = catalog.toy(spark)
    spec = QuerySpec(spec.source, spec.group_by, Vector([Avg(), Stddev()]), spec.value, spec.dims)
    preds = [Predicate.of(sensor=Interval(3, 3))]
    rows = input_groups(spec, Labels({12: (3, 4), 13: 1.0}, [11]))
    one, two = (f(rows, spec.agg, preds).first().influence for f in (scorer.conditional, scorer.recompute))
    full = scorer.sampled(rows, scorer.group_states(rows, spec.agg), spec.agg, preds, 1.0).first().influence
    assert one == pytest.approx(two) == pytest.approx(full)
    groups = {g: [[r.val for r in rows.where(f"g = {g}").collect() if keep or r.sensor != 3] for keep in (1, 0)] for g in (11, 12, 13)}
    change = {g: np.array([np.mean(a) - np.mean(b), np.std(a, ddof=1) - np.std(b, ddof=1)]) / (len(a) - len(b)) for g, (a, b) in groups.items()}
    want = 0.5 * (change[12] @ np.array([0.6, 0.8]) + change[13].sum() * 0.5**0.5) / 2
    assert one == pytest.approx(want - 0.5 * np.linalg.norm(change[11]))
    with pytest.raises(ValueError):
        Labels({12: (1, 2, 3)}).frame(spec)
    with pytest.raises(ValueError):
        Vector([Avg(), Median()])


def test_mode_takes_the_smallest_of_ties(spark):
    df = spark.createDataFrame([(1, "outlier", 1.0, x, k) for k, x in enumerate([5, 5, 2, 2, 9])], "g int, label string, v double, val int, k int")
    got = scorer.conditional(df, Mode(), [Predicate.of(k=Interval(2, 2)), Predicate.of(k=Interval(0, 0))]).orderBy("pred_id").collect()
    assert [r.outlier_inf for r in got] == [-3.0, 0.0]
    assert scorer.recompute(df, Mode(), [Predicate.of(k=Interval(2, 2))]).first().outlier_inf == -3.0


def test_sample_is_stable_and_close(spark, cubes):
    rows, preds = cubes.df, [Predicate.of(b1=Interval(3, 9), b2=Interval(4, 10))]
    part = scorer.hash_sample(rows, 0.5, ["g", "val", "b1", "b2"])
    assert part.count() == part.repartition(3).count() and 0.4 < part.count() / rows.count() < 0.6
    full = scorer.group_states(rows, cubes.spec.agg)
    exact = scorer.conditional(rows, cubes.spec.agg, preds, 0.5).first().influence
    assert scorer.sampled(part, full, cubes.spec.agg, preds, 0.5, 0.5).first().influence == pytest.approx(exact, rel=0.25)
    assert scorer.sampled(rows, full, cubes.spec.agg, preds, 1.0, 0.5).first().influence == pytest.approx(exact)
    with pytest.raises(ValueError):
        scorer.sampled(part, full, Max(), preds, 0.5)
