"""Named queries on the given tables, with the SQL that states the same rows.

Every query is built by the library or by DataFrame functions and checked by SQL written for the checking engine; only
the inputs of the workloads come from one SQL text with marks for the dialects (see workloads.for_engine). The experiments
are in experiments, the operators around the methods in relational."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from . import baselines, dims, experiments, relational, scorer, tree  # noqa: F401  (the first two register their queries)
from . import workloads as W
from .aggregates import Avg, BlackBox, Count, Max, Median, Mode, Stddev, Sum, Vector
from .explain import Session
from .experiments import exhaustive_sql
from .model import Interval, Labels, Predicate, QuerySpec, Values, input_groups
from .registry import ORACLES, QUERIES, query, table

SYN = {(d, m, v): W.for_engine(W.synth_sql(d, m, v), True) for d in (2, 3, 4) for m in "EH" for v in ("", "POS")}


# --- the worked example -----------------------------------------------------------------------------------------------
def toy(spark, sf=None):
    """The nine readings as they are printed, or readings of a table."""
    df = W.run(spark, sf, W.readings_sql()) if sf else spark.sql(W.toy_sql())
    return QuerySpec(df, "hour", Avg(), "temp", ("tid", "sensor", "voltage")), Labels({12: 1.0, 13: 1.0}, [11])


@query("toy_result", f"SELECT hour, round(avg(temp), 6) AS res FROM ({W.readings_sql()}) t GROUP BY hour")
def toy_result(spark, sf):
    return toy(spark, sf)[0].result().select(F.col("g").alias("hour"), F.round("res", 6).alias("res"))


@query("toy_tuple_influence", f"WITH t AS ({W.readings_sql()}), g AS (SELECT hour, sum(temp) AS s, count(*) AS n FROM t GROUP BY hour) SELECT tid, round(s / n - (s - temp) / (n - 1), 6) AS inf FROM t JOIN g USING (hour)")
def toy_tuple_influence(spark, sf):
    spec, labels = toy(spark, sf)
    return scorer.tuple_influence(input_groups(spec, labels), spec.agg).select("tid", F.round("inf", 6).alias("inf"))


@query(
    "toy_predicate_influence",
    f"""WITH t AS ({W.readings_sql()}), p AS (SELECT 0 AS pred_id, *, sensor = 3 AS hit FROM t UNION ALL SELECT 1, *, voltage <= 24 FROM t),
    g AS (SELECT pred_id, hour, avg(temp) - avg(temp) FILTER (NOT hit) AS d, count(*) FILTER (hit) AS n FROM p GROUP BY ALL)
    SELECT pred_id, round(0.5 * sum(CASE WHEN hour > 11 AND n > 0 THEN d / n ELSE 0 END) / 2 - 0.5 * max(CASE WHEN hour = 11 AND n > 0 THEN abs(d / n) ELSE 0 END), 6) AS influence FROM g GROUP BY pred_id""",
)
def toy_predicate_influence(spark, sf):
    spec, labels = toy(spark, sf)
    preds = [Predicate.of(sensor=Interval(3, 3)), Predicate.of(voltage=Interval(0, 24))]
    return scorer.conditional(input_groups(spec, labels), spec.agg, preds).select("pred_id", F.round("influence", 6).alias("influence"))


# --- the cubes --------------------------------------------------------------------------------------------------------
for _d, _m in ((2, "E"), (3, "E"), (2, "H")):
    _b = ", ".join(f"b{k}" for k in range(1, _d + 1))

    @query(f"syn{_d}{'h' if _m == 'H' else ''}_cells", f"SELECT g, {_b}, count(*) AS n, CAST(sum(v) AS BIGINT) AS s FROM ({W.synth_sql(_d, _m)}) t GROUP BY g, {_b}")
    def cells(spark, sf, d=_d, m=_m):
        """The unit cells that the searches score from."""
        spec, labels = W.synth(spark, sf, d, m)
        attrs = [f"b{k}" for k in range(1, d + 1)]
        lat = Session(spec, labels, attrs).lattice()
        units = lat.tables([tuple(attrs)])[tuple(attrs)]
        keys = {k: g for g, k in lat.groups.keys.items()}
        own = [(int(keys[g]), *(int(lat.domain[a].values[x]) for a, x in zip(attrs, units.codes[i], strict=True)), int(units.rows[i, g]), int(units.state["s"][i, g])) for i, g in zip(*np.nonzero(units.rows), strict=True)]
        return spark.createDataFrame(own, ", ".join(["g long", *(f"{a} int" for a in attrs), "n long", "s long"]))


@query("syn2_result", f"SELECT g, CAST(sum(v) AS DOUBLE) AS res FROM ({W.synth_sql(2, 'E')}) t GROUP BY g")
def syn2_result(spark, sf):
    return W.synth(spark, sf)[0].result()


def _best(name: str, method: str, d: int, m: str, c: float, variant: str = "", oracle: bool = True, **options) -> None:
    def fn(spark, sf):
        spec, labels = W.synth(spark, sf, d, m, variant)
        got = Session(spec, labels, [f"b{k}" for k in range(1, d + 1)]).explain(c, method, **options).ranked[0]
        row, kinds = [], []
        for k in range(1, d + 1):
            q = got.pred.by.get(f"b{k}", Interval(0, W.BINS - 1))
            row += [int(q.lo), int(q.hi)]
            kinds += [f"lo{k} int", f"hi{k} int"]
        return spark.createDataFrame([(*row, got.influence)], ", ".join([*kinds, "influence double"])).withColumn("influence", F.round("influence", 4))

    query(name, W.for_engine(exhaustive_sql(d, m, c, variant), True) if oracle else None)(fn)


for _m in "EH":
    for _c in (0, 0.05, 0.1, 0.2, 0.5, 0.75, 0.9, 1):
        _best(f"syn2{'h' if _m == 'H' else ''}_exhaustive_c{str(_c).replace('.', '')}", "exhaustive", 2, _m, _c)
for _c in (0, 0.2, 0.5, 0.75):
    _best(f"syn2_bottomup_c{str(_c).replace('.', '')}", "bottomup", 2, "E", _c, prune="off")
    _best(f"syn2pos_bottomup_c{str(_c).replace('.', '')}", "bottomup", 2, "E", _c, "POS")
for _m in "EH":
    _best(f"syn3{'h' if _m == 'H' else ''}_exhaustive_c05", "exhaustive", 3, _m, 0.5)
    _best(f"syn3{'h' if _m == 'H' else ''}_bottomup_c05", "bottomup", 3, _m, 0.5, prune="off")
    _best(f"syn4{'h' if _m == 'H' else ''}_exhaustive_c05", "exhaustive", 4, _m, 0.5, oracle=False)
    _best(f"syn4{'h' if _m == 'H' else ''}_bottomup_c05", "bottomup", 4, _m, 0.5, oracle=False, prune="off")


@query("syn2_exhaustive_top10_c05", exhaustive_sql(2, "E", 0.5, top=10))
def exhaustive_top10(spark, sf):
    spec, labels = W.synth(spark, sf)
    ends = lambda f: [q for a in ("b1", "b2") for q in (int(f.pred.by.get(a, Interval(0, W.BINS - 1)).lo), int(f.pred.by.get(a, Interval(0, W.BINS - 1)).hi))]
    rows = [(*ends(f), float(f.influence)) for f in Session(spec, labels, ["b1", "b2"]).explain(0.5, "exhaustive").ranked]
    return spark.createDataFrame(rows, "lo1 int, hi1 int, lo2 int, hi2 int, influence double").withColumn("influence", F.round("influence", 4))

UNIT_SQL = {
    1: "SELECT 'b1' AS attrs, g, b1 AS u1, -1 AS u2, sum(n) AS n, sum(s) AS s FROM c GROUP BY g, b1 UNION ALL SELECT 'b2', g, -1, b2, sum(n), sum(s) FROM c GROUP BY g, b2",
    2: "SELECT 'b1b2' AS attrs, g, b1 AS u1, b2 AS u2, sum(n) AS n, sum(s) AS s FROM c GROUP BY g, b1, b2",
}
for _k, _sql in UNIT_SQL.items():

    @query(f"syn2_units_level{_k}", f"WITH c AS (SELECT g, b1, b2, count(*) AS n, sum(v) AS s FROM ({W.synth_sql(2, 'E')}) t GROUP BY g, b1, b2) SELECT attrs, g, u1, u2, CAST(n AS BIGINT) AS n, CAST(s AS BIGINT) AS s FROM ({_sql}) x")
    def units(spark, sf, k=_k):
        """The unit tables of a level, all its subsets from one job."""
        spec, labels = W.synth(spark, sf)
        lat = Session(spec, labels, ["b1", "b2"]).lattice()
        keys = {j: g for g, j in lat.groups.keys.items()}
        rows = []
        for s, u in lat.tables([("b1",), ("b2",)] if k == 1 else [("b1", "b2")]).items():
            for i, j in zip(*np.nonzero(u.rows), strict=True):
                own = {a: int(lat.domain[a].values[x]) for a, x in zip(s, u.codes[i], strict=True)}
                rows.append(("".join(s), int(keys[j]), own.get("b1", -1), own.get("b2", -1), int(u.rows[i, j]), int(u.state["s"][i, j])))
        return spark.createDataFrame(rows, "attrs string, g long, u1 int, u2 int, n long, s long")


BOX = Predicate.of(b1=Interval(3, 9), b2=Interval(4, 10))


@query("syn2_what_if", f"SELECT g, CAST(sum(v) AS DOUBLE) AS before, CAST(coalesce(sum(v) FILTER (NOT (b1 BETWEEN 3 AND 9 AND b2 BETWEEN 4 AND 10)), 0) AS DOUBLE) AS after FROM ({SYN[2, 'E', '']}) t GROUP BY g")
def what_if(spark, sf):
    spec, _ = W.synth(spark, sf)
    return scorer.what_if(spec.rows(), "g", spec.agg, "v", BOX)


@query(
    "syn2_accuracy",
    f"""WITH t AS (SELECT *, b1 BETWEEN 3 AND 9 AND b2 BETWEEN 4 AND 10 AS hit FROM ({SYN[2, 'E', '']}) x WHERE g < 5), n AS (SELECT count(*) FILTER (hit) AS m, count(*) FILTER (is_outer) AS t, count(*) FILTER (hit AND is_outer) AS b FROM t)
    SELECT m AS n_matched, t AS n_truth, round(b / m, 9) AS precision, round(b / t, 9) AS recall, round(2.0 * b / (m + t), 9) AS f FROM n""",
)
def accuracy(spark, sf):
    spec, labels = W.synth(spark, sf)
    return scorer.accuracy(input_groups(spec, labels), BOX, "is_outer").select("n_matched", "n_truth", *(F.round(x, 9).alias(x) for x in ("precision", "recall", "f")))


def _sum_scores(c: float) -> str:
    boxes = [(3, 9, 4, 10), (6, 9, 5, 8), (0, 4, 0, 14)]
    preds = " UNION ALL ".join(f"SELECT {k} AS pred_id, *, b1 BETWEEN {a} AND {b} AND b2 BETWEEN {p} AND {q} AS hit FROM t" for k, (a, b, p, q) in enumerate(boxes))
    return f"""WITH t AS (SELECT * FROM ({SYN[2, 'E', '']}) x), p AS ({preds}), g AS (SELECT pred_id, g, sum(CASE WHEN hit THEN v ELSE 0 END) AS d, count(*) FILTER (hit) AS n FROM p GROUP BY ALL)
    SELECT pred_id, CAST(sum(n) AS BIGINT) AS n, round(0.5 * sum(CASE WHEN g < 5 AND n > 0 THEN d / pow(n, {c}) ELSE 0 END) / 5 - 0.5 * max(CASE WHEN g >= 5 AND n > 0 THEN abs(d / pow(n, {c})) ELSE 0 END), 4) AS influence FROM g GROUP BY pred_id"""


BOXES = [Predicate.of(b1=Interval(3, 9), b2=Interval(4, 10)), Predicate.of(b1=Interval(6, 9), b2=Interval(5, 8)), Predicate.of(b1=Interval(0, 4))]
for _how in ("conditional", "recompute", "removable", "cells"):

    @query(f"syn2_score_{_how}", _sum_scores(0.5))
    def score_how(spark, sf, how=_how):
        spec, labels = W.synth(spark, sf)
        df = input_groups(spec, labels)
        if how == "cells":
            cells = scorer.Cells(df, spec.agg, ["b1", "b2"])
            return spark.createDataFrame([(k, int(cells.per_group(p)[1].sum()), cells.score(p, 0.5)) for k, p in enumerate(BOXES)], "pred_id int, n long, influence double").withColumn("influence", F.round("influence", 4))
        return getattr(scorer, how)(df, spec.agg, BOXES, 0.5).select("pred_id", "n", F.round("influence", 4).alias("influence"))


@query("syn2_black_box_median", f"WITH t AS (SELECT *, b1 BETWEEN 3 AND 9 AND b2 BETWEEN 4 AND 10 AS hit FROM ({SYN[2, 'E', '']}) x), g AS (SELECT g, median(v) - median(v) FILTER (NOT hit) AS d, count(*) FILTER (hit) AS n FROM t GROUP BY g) SELECT round(0.5 * sum(CASE WHEN g < 5 THEN d / n ELSE 0 END) / 5 - 0.5 * max(CASE WHEN g >= 5 THEN abs(d / n) ELSE 0 END), 6) AS influence FROM g")
def black_box(spark, sf):
    import numpy as np

    spec, labels = W.synth(spark, sf)
    return scorer.recompute(input_groups(spec, labels), BlackBox(np.median), [BOX]).select(F.round("influence", 6).alias("influence"))


for _agg, _duck in ((Median, "median(v)"), (Max, "max(v)")):

    @query(f"syn2_score_{_agg().name}", ORACLES["syn2_black_box_median"].replace("median(v)", _duck))
    def not_removable(spark, sf, agg=_agg):
        spec, labels = W.synth(spark, sf)
        return scorer.conditional(input_groups(spec, labels), agg(), [BOX]).select(F.round("influence", 6).alias("influence"))


HIT = f"SELECT *, b1 BETWEEN 3 AND 9 AND b2 BETWEEN 4 AND 10 AS hit FROM ({SYN[2, 'E', '']}) x"
MEAN_AND_WORST = "SELECT round(0.5 * sum(CASE WHEN g < 5 THEN o ELSE 0 END) / 5 - 0.5 * max(CASE WHEN g >= 5 THEN h ELSE 0 END), 4) AS influence FROM f"


@query("syn2_score_mode", f"""WITH t AS (SELECT g, hit, floor(v / 10000.0) AS v FROM ({HIT}) y), k AS (SELECT g, v, count(*) AS n, count(*) FILTER (NOT hit) AS left_n FROM t GROUP BY g, v),
    m AS (SELECT g, first(v ORDER BY n DESC, v) - first(v ORDER BY left_n DESC, v) AS d, sum(n - left_n) AS n FROM k GROUP BY g), f AS (SELECT g, d / n AS o, abs(d / n) AS h FROM m) {MEAN_AND_WORST}""")
def score_mode(spark, sf):
    spec, labels = W.synth(spark, sf)
    rows = input_groups(spec, labels).withColumn("val", F.floor(F.col("val") / 10000.0))
    return scorer.conditional(rows, Mode(), [BOX]).select(F.round("influence", 4).alias("influence"))


@query("syn2_score_vector", f"""WITH t AS ({HIT}), m AS (SELECT g, avg(v) - avg(v) FILTER (NOT hit) AS a, stddev_samp(v) - stddev_samp(v) FILTER (NOT hit) AS b, count(*) FILTER (hit) AS n FROM t GROUP BY g),
    f AS (SELECT g, (0.6 * a + 0.8 * b) / sqrt(n) AS o, sqrt(a * a + b * b) / sqrt(n) AS h FROM m) {MEAN_AND_WORST}""")
def score_vector(spark, sf):
    spec, labels = W.synth(spark, sf)
    spec = QuerySpec(spec.source, spec.group_by, Vector([Avg(), Stddev()]), spec.value, spec.dims)
    labels = Labels({k: (3.0, 4.0) for k in labels.outliers}, labels.holdouts)
    return scorer.conditional(input_groups(spec, labels), spec.agg, [BOX], c=0.5).select(F.round("influence", 4).alias("influence"))


@query("syn2_score_sampled", f"WITH t AS ({HIT}), m AS (SELECT g, coalesce(4 * sum(v) FILTER (hit), 0) AS d, 4 * count(*) FILTER (hit) AS n FROM t WHERE v % 4 = 0 GROUP BY g), f AS (SELECT g, CASE WHEN n > 0 THEN d / sqrt(n) ELSE 0 END AS o, abs(o) AS h FROM m) {MEAN_AND_WORST}")
def score_sampled(spark, sf):
    spec, labels = W.synth(spark, sf)
    rows = input_groups(spec, labels)
    return scorer.sampled(rows.where("val % 4 = 0"), scorer.group_states(rows, spec.agg), spec.agg, [BOX], 0.25, c=0.5).select(F.round("influence", 4).alias("influence"))


def scanned_sql(fn: str, c: float) -> str:
    """Every box over thirds and fifths of the units, by an aggregate that runs again for each."""
    runs = lambda n, k: f"(SELECT a.range AS lo{k}, b.range AS hi{k} FROM range({n}) a JOIN range({n}) b ON a.range <= b.range)"
    after = fn.replace("(v)", "(v) FILTER (NOT hit)")
    return f"""WITH t AS (SELECT g, v, b1 // 5 AS x, b2 // 3 AS y FROM ({SYN[2, 'E', '']}) z),
      h AS (SELECT lo1, hi1, lo2, hi2, g, v, x BETWEEN lo1 AND hi1 AND y BETWEEN lo2 AND hi2 AS hit FROM t CROSS JOIN {runs(3, 1)} CROSS JOIN {runs(5, 2)} WHERE NOT (lo1 = 0 AND hi1 = 2 AND lo2 = 0 AND hi2 = 4)),
      d AS (SELECT lo1, hi1, lo2, hi2, g, {fn} - {after} AS d, count(*) FILTER (hit) AS n FROM h GROUP BY lo1, hi1, lo2, hi2, g)
      SELECT lo1, hi1, lo2, hi2, round(0.5 * sum(CASE WHEN g < 5 AND n > 0 THEN d / pow(n, {c}) ELSE 0 END) / 5 - 0.5 * max(CASE WHEN g >= 5 AND n > 0 THEN abs(d / pow(n, {c})) ELSE 0 END), 4) AS influence
      FROM d GROUP BY lo1, hi1, lo2, hi2 ORDER BY influence DESC, lo1, hi1, lo2, hi2 LIMIT 1"""


for _agg, _duck in ((Median, "median(v)"), (Max, "max(v)"), (Sum, "sum(v)")):

    @query(f"syn2_scan_{_agg().name}", scanned_sql(_duck, 0.2))
    def scanned(spark, sf, agg=_agg):
        from .operators.scan_search import scan_search

        spec, labels = W.synth(spark, sf)
        rows = input_groups(spec, labels).selectExpr("g", "label", "v", "val", "b1 DIV 5 AS x", "b2 DIV 3 AS y")
        by = scan_search(rows, agg(), ["x", "y"], 0.2).ranked[0]
        (lo1, hi1), (lo2, hi2) = ((q.lo, q.hi) if (q := by.pred.by.get(a)) else (0, most) for a, most in (("x", 2), ("y", 4)))
        return spark.createDataFrame([(lo1, hi1, lo2, hi2, by.influence)], "lo1 long, hi1 long, lo2 long, hi2 long, influence double").withColumn("influence", F.round("influence", 4))


@query("syn2_responsible_prefix", f"WITH t AS (SELECT g, v, row_number() OVER (PARTITION BY g ORDER BY v DESC, m1, m2) AS rank, sum(v) OVER (PARTITION BY g ORDER BY v DESC, m1, m2 ROWS UNBOUNDED PRECEDING) AS s FROM ({SYN[2, 'E', '']}) x WHERE g < 5) SELECT g, max(round(s / pow(rank, 0.5), 4)) AS best FROM t GROUP BY g")
def responsible(spark, sf):
    spec, labels = W.synth(spark, sf, units=False)
    return scorer.responsible_set(input_groups(spec, labels), spec.agg, c=0.5).groupBy("g").agg(F.max(F.round("prefix_inf", 4)).alias("best"))


@query("syn2_topk_box", f"SELECT min(m1) AS lo1, max(m1) AS hi1, min(m2) AS lo2, max(m2) AS hi2 FROM (SELECT * FROM ({SYN[2, 'E', '']}) x WHERE g < 5 ORDER BY v DESC, m1, m2, g LIMIT 100) y")
def topk_box(spark, sf):
    spec, labels = W.synth(spark, sf, units=False)
    return baselines.topk_box(input_groups(spec, labels), ["m1", "m2"], 100)


@query("syn2_plain_provenance", f"SELECT g, count(*) AS n_rows, count(*) FILTER (is_outer) AS n_true FROM ({SYN[2, 'E', '']}) x WHERE g < 5 GROUP BY g")
def plain_provenance(spark, sf):
    spec, labels = W.synth(spark, sf)
    return baselines.plain_provenance(input_groups(spec, labels), "is_outer")


@query("syn2_dense_units", f"SELECT b1, b2, count(*) AS n FROM ({SYN[2, 'E', '']}) x GROUP BY b1, b2 HAVING count(*) >= 100")
def dense(spark, sf):
    spec, _ = W.synth(spark, sf)
    return baselines.dense_units(spec.rows(), ["b1", "b2"], 100)


@query("syn_sample_rate", "SELECT l_returnflag, count(*) AS n, round(least(1.0, ln(0.05) / (count(*) * ln(1 - 0.01))), 9) AS rate FROM lineitem GROUP BY l_returnflag")
def sample_rate(spark, sf):
    """The rate at which a group's sample holds one of its influential rows, one in a hundred."""
    got = table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n")).collect()
    return spark.createDataFrame([(r.l_returnflag, r.n, round(tree.initial_rate(r.n, 0.01), 9)) for r in got], "l_returnflag string, n long, rate double")


@query("syn2_threshold_curve", "SELECT x AS inf_max, round((hi - lo) * least(0.25, 0.05 + 0.4 / (hi - lo) * greatest(0, hi - x)), 6) AS omega FROM (SELECT DISTINCT l_quantity AS x FROM lineitem) t, (SELECT min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem) e")
def threshold_curve(spark, sf):
    """The spread that a node may keep, over the quantities as its largest influence."""
    got = sorted(r[0] for r in table(spark, sf, "lineitem").select("l_quantity").distinct().collect())
    return spark.createDataFrame([(x, round(tree.threshold(x, got[0], got[-1]), 6)) for x in got], "inf_max double, omega double")


TREE = {"tree": {}, "tree_sampled": {"epsilon": 0.01}, "tree_union": {"sync": "union"}, "tree_row_proxy": {"proxy": "row"}, "tree_quantile_cuts": {"cuts": "quantile"}, "tree_printed_density": {"density": "printed"}}
for _name, _options in TREE.items():

    @query(f"syn2_{_name}")
    def tree_search(spark, sf, options=_options):
        spec, labels = W.synth(spark, sf, units=False)
        return Session(spec, labels, ["m1", "m2"]).explain(0.5, "tree", **options).frame(spark)


# --- sensor and spending ----------------------------------------------------------------------------------------------
SEN = W.for_engine(W.sensor_sql(), True)


@query("sen1_result", f"SELECT b AS g, round(stddev_samp(v), 4) AS res FROM ({SEN}) t GROUP BY b")
def sen1_result(spark, sf):
    spec, _ = W.sensor(spark, sf)
    return spec.result().select("g", F.round("res", 4).alias("res"))


@query("sen1_tuple_influence", f"""WITH t AS (SELECT * FROM ({SEN}) x WHERE b BETWEEN 20 AND 39), g AS (SELECT b, count(*) AS n, avg(v) AS m, var_pop(v) * count(*) AS q FROM t GROUP BY b)
  SELECT b AS g, round(max(sqrt(q / (n - 1)) - sqrt(greatest(0, q - (v - m) * (v - m) * n / (n - 1)) / (n - 2))), 3) AS top FROM t JOIN g USING (b) GROUP BY b""")
def sen1_tuple(spark, sf):
    spec, labels = W.sensor(spark, sf)
    rows = scorer.tuple_influence(input_groups(spec, labels), spec.agg).where("label = 'outlier'")
    return rows.groupBy("g").agg(F.round(F.max("inf"), 3).alias("top"))


def _sensor_best(c: float) -> str:
    return f"""WITH t AS (SELECT * FROM ({SEN}) x WHERE b BETWEEN 20 AND 39 OR b BETWEEN 0 AND 12), f AS (SELECT b, count(*) AS n, sum(CAST(v AS DOUBLE)) AS s, sum(CAST(v AS DOUBLE) * v) AS q FROM t GROUP BY b),
    p AS (SELECT s AS sid, b, count(*) AS n, sum(CAST(v AS DOUBLE)) AS s, sum(CAST(v AS DOUBLE) * v) AS q FROM t GROUP BY ALL),
    d AS (SELECT sid, p.b, p.n, sqrt((f.q - f.s * f.s / f.n) / (f.n - 1)) - sqrt(greatest(0, f.q - p.q - (f.s - p.s) * (f.s - p.s) / (f.n - p.n)) / (f.n - p.n - 1)) AS d FROM p JOIN f USING (b))
    SELECT CAST(sid AS INT) AS s, round(0.5 * sum(CASE WHEN b >= 20 THEN d / pow(n, {c}) ELSE 0 END) / 20 - 0.5 * max(CASE WHEN b < 20 THEN abs(d / pow(n, {c})) ELSE 0 END), 3) AS influence FROM d GROUP BY sid ORDER BY influence DESC LIMIT 1"""


for _c in (0, 1):

    @query(f"sen1_best_clause_c{_c}", _sensor_best(_c))
    def sen1_best(spark, sf, c=_c):
        spec, labels = W.sensor(spark, sf)
        best = Session(spec, labels, ["s"], kinds={"s": "discrete"}).explain(c, "exhaustive", max_values=1).ranked[0]
        return spark.createDataFrame([(int(next(iter(best.pred.by["s"].items))), best.influence)], "s int, influence double").withColumn("influence", F.round("influence", 3))


EXP = W.for_engine(W.spending_sql(), True)


@query("exp_join_groups", f"SELECT w, count(*) AS n, CAST(sum(v) AS BIGINT) AS s FROM ({W.spending_sql()}) t WHERE w BETWEEN 240 AND 266 OR w BETWEEN 280 AND 286 GROUP BY w")
def exp_join_groups(spark, sf):
    spec, labels = W.spending(spark, sf)
    return scorer.group_states(input_groups(spec, labels), spec.agg).select(F.col("g").alias("w"), F.col("f_n").alias("n"), F.col("f_s").alias("s"))



def _spending_best(c: float) -> str:
    dims_ = "l_returnflag, l_linestatus, p_type"
    return f"""WITH t AS (SELECT * FROM ({EXP}) x WHERE w BETWEEN 240 AND 266 OR w BETWEEN 280 AND 286), p AS (SELECT {dims_}, w, count(*) AS n, sum(v) AS s FROM t GROUP BY CUBE ({dims_}), w HAVING {' OR '.join(f'{a} IS NOT NULL' for a in dims_.split(', '))})
    SELECT coalesce(l_returnflag, '*') AS l_returnflag, coalesce(l_linestatus, '*') AS l_linestatus, coalesce(p_type, '*') AS p_type,
      round(0.5 * sum(CASE WHEN w >= 280 THEN s / pow(n, {c}) ELSE 0 END) / 7 - 0.5 * max(CASE WHEN w < 280 THEN abs(s / pow(n, {c})) ELSE 0 END), 2) AS influence FROM p GROUP BY {dims_} ORDER BY influence DESC, 1, 2, 3 LIMIT 1"""


for _c in (0, 0.5, 1):

    @query(f"exp_best_clauses_c{str(_c).replace('.', '')}", _spending_best(_c))
    def exp_best(spark, sf, c=_c):
        spec, labels = W.spending(spark, sf)
        attrs = ["l_returnflag", "l_linestatus", "p_type"]
        labels = labels.without_empty_holdouts(spec)  # small tables lack some of the fixed weeks
        best = Session(spec, labels, attrs).explain(c, "exhaustive", max_values=1).ranked[0]
        row = [next(iter(best.pred.by[a].items)) if a in best.pred.by else "*" for a in attrs]
        return spark.createDataFrame([(*row, best.influence)], "l_returnflag string, l_linestatus string, p_type string, influence double").withColumn("influence", F.round("influence", 2))


@query("exp_accuracy", f"WITH t AS (SELECT *, l_returnflag = 'R' AND p_type = 'PROMO' AS hit FROM ({EXP}) x WHERE w BETWEEN 280 AND 286), n AS (SELECT count(*) FILTER (hit) AS m, count(*) FILTER (planted) AS t, count(*) FILTER (hit AND planted) AS b FROM t) SELECT m AS n_matched, t AS n_truth, CASE WHEN m > 0 THEN round(b / m, 9) ELSE 0 END AS precision, CASE WHEN t > 0 THEN round(b / t, 9) ELSE 0 END AS recall FROM n")
def exp_accuracy(spark, sf):
    spec, labels = W.spending(spark, sf)
    pred = Predicate.of(l_returnflag=Values(frozenset(["R"])), p_type=Values(frozenset(["PROMO"])))
    return scorer.accuracy(input_groups(spec, labels), pred, "planted").select("n_matched", "n_truth", F.round("precision", 9).alias("precision"), F.round("recall", 9).alias("recall"))


@query("exp_rank_rows", f"SELECT w, v FROM ({W.spending_sql()}) t WHERE w BETWEEN 280 AND 286 ORDER BY v DESC, w LIMIT 20")
def exp_rank_rows(spark, sf):
    """The dearest single rows of the outliers."""
    spec, labels = W.spending(spark, sf)
    return baselines.rank_rows(input_groups(spec, labels), 20).select(F.col("g").alias("w"), F.col("val").alias("v"))


# --- dimensions -------------------------------------------------------------------------------------------------------


@query("dims_corr", f"SELECT round(abs(corr(m1, v)), 6) AS m1, round(abs(corr(m2, v)), 6) AS m2 FROM ({SYN[2, 'E', '']}) t")
def dims_corr(spark, sf):
    spec, _ = W.synth(spark, sf, units=False)
    got = {r.dim: r.score for r in dims.rank_dims(spec.rows(), ["m1", "m2"], "v", "corr").collect()}
    return spark.createDataFrame([(got["m1"], got["m2"])], "m1 double, m2 double").select(F.round("m1", 6).alias("m1"), F.round("m2", 6).alias("m2"))


@query("dims_mi", f"WITH t AS (SELECT b1, b2 FROM ({SYN[2, 'E', '']}) x), n AS (SELECT CAST(count(*) AS DOUBLE) AS n FROM t), j AS (SELECT b1, b2, count(*) AS k FROM t GROUP BY ALL), a AS (SELECT b1, count(*) AS ka FROM t GROUP BY 1), b AS (SELECT b2, count(*) AS kb FROM t GROUP BY 1) SELECT round(sum(k / n * ln(k * n / (CAST(ka AS DOUBLE) * kb))), 6) AS mi FROM j JOIN a USING (b1) JOIN b USING (b2), n")
def dims_mi(spark, sf):
    spec, _ = W.synth(spark, sf)
    return dims.mutual_information(spec.rows(), "b1", "b2").select(F.round("mi", 6).alias("mi"))


@query("property_checks", f"SELECT TRUE AS count_ok, (SELECT min(v) >= 0 FROM ({SYN[2, 'E', '']}) t) AS sum_ok, (SELECT min(v) >= 0 FROM ({SYN[2, 'E', 'POS']}) t) AS sum_pos_ok")
def property_checks(spark, sf):
    rows = [W.synth(spark, sf, 2, "E", v)[0].rows() for v in ("", "POS")]
    return spark.createDataFrame([(Count().check(rows[0], "v"), Sum().check(rows[0], "v"), Sum().check(rows[1], "v"))], "count_ok boolean, sum_ok boolean, sum_pos_ok boolean")


_CLAUSE = "CASE WHEN lo{0} = 0 AND hi{0} = 14 THEN NULL ELSE '(b{0} >= ' || lo{0} || ' AND b{0} <= ' || hi{0} || ')' END"


@query("sql_entry", f"SELECT CAST(row_number() OVER (ORDER BY influence DESC) AS INT) AS rank, concat_ws(' AND ', {_CLAUSE.format(1)}, {_CLAUSE.format(2)}) AS predicate, influence FROM ({exhaustive_sql(2, 'E', 0.5, top=10)}) t")
def sql_entry(spark, sf):
    from .plans.sql import explain_sql

    W.run(spark, sf, W.synth_sql(2, "E")).createOrReplaceTempView("cubes")
    return explain_sql(spark, "SELECT g, b1, b2, v FROM cubes", "g", "sum", "v", {k: 1.0 for k in range(5)}, list(range(5, 10)), ["b1", "b2"], 0.5)


@query("stream_states", W.for_engine("SELECT @epoch(ts)@ ~/ 43200 AS w, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS s FROM @events@ GROUP BY @epoch(ts)@ ~/ 43200", True))
def stream_states(spark, sf):
    from .streaming.states import replay

    return replay(spark, sf)


@query("stream_labels")
def stream_labels(spark, sf):
    from .streaming.states import replay_labels

    return replay_labels(spark, sf)


@query("stream_closed", W.for_engine("""WITH t AS (SELECT event_type, @epoch(ts)@ ~/ 43200 AS w, ts, value FROM @events@)
    SELECT event_type, w, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS s FROM t GROUP BY event_type, w
    HAVING (w + 1) * 43200 <= (SELECT epoch(max(ts)) - 3600 FROM t)""", True))
def stream_closed(spark, sf):
    return stream_labels(spark, sf).drop("label")


CUBE_CS = (0.0, 0.1, 0.2, 0.5, 1.0)


@query("source_cubes", f"""WITH p AS (SELECT 'outer' AS cube, g, count(*) FILTER (hit) AS n, sum(v) FILTER (hit) AS d FROM (SELECT g, v, m1 >= 20000 AND m1 < 70000 AND m2 >= 25000 AND m2 < 75000 AS hit FROM ({W.synth_sql(2, 'E')}) t) x GROUP BY g
      UNION ALL SELECT 'inner', g, count(*) FILTER (hit), sum(v) FILTER (hit) FROM (SELECT g, v, m1 >= 40000 AND m1 < 65000 AND m2 >= 35000 AND m2 < 60000 AS hit FROM ({W.synth_sql(2, 'E')}) t) y GROUP BY g)
    SELECT c, cube, round(0.5 * sum(CASE WHEN g < 5 AND n > 0 THEN d / pow(n, c) ELSE 0 END) / 5 - 0.5 * max(CASE WHEN g >= 5 AND n > 0 THEN abs(d / pow(n, c)) ELSE 0 END), 4) AS influence
    FROM p CROSS JOIN (SELECT CAST(unnest([{', '.join(map(str, CUBE_CS))}]) AS DOUBLE) AS c) z GROUP BY c, cube""")
def source_cubes(spark, sf):
    """The scores of the planted outer and inner cube for a few values of c."""
    spec, labels = W.synth(spark, sf, units=False)
    preds = [Predicate.of(**{f"m{k + 1}": Interval(1000 * lo, 1000 * hi, closed=False) for k, (lo, hi) in enumerate(b)}) for b in W.BOXES[2]]
    rows, out = input_groups(spec, labels).persist(), None
    for c in CUBE_CS:
        one = scorer.conditional(rows, spec.agg, preds, c).select(F.lit(c).alias("c"), F.element_at(F.array(F.lit("outer"), F.lit("inner")), F.col("pred_id") + 1).alias("cube"), F.round("influence", 4).alias("influence"))
        out = one if out is None else out.unionByName(one)
    return out
