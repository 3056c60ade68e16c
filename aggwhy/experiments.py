"""The experiments of the reference on the given tables: accuracy by c, search, dimensions and difficulty; cost by
dimensions, c and rows; best-so-far traces; reuse; the sensor, spending and natural workloads."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, lattice, scorer, search
from . import dims as D
from . import workloads as W
from .aggregates import Avg, Count, Sum
from .attrs import profile
from .explain import Session
from .marks import marked
from .model import Interval, Labels, Predicate, QuerySpec, label_top_k
from .oracles import best_sql, binned
from .registry import query, table
from .tree import MOST_CODES

CS = (0, 0.05, 0.1, 0.2, 0.5, 0.75, 0.9, 1)
TRUTHS = ("is_outer", "is_inner")


def exhaustive_sql(d: int, m: str, c: float, variant: str = "", top: int = 1, lam: float = 0.5) -> str:
    """Every box of unit runs, one dimension at a time: cells are summed over the runs of b1, those over b2, and so on."""
    b = ", ".join(f"b{k}" for k in range(1, d + 1))
    cells = f"SELECT g, {b}, CAST(count(*) AS BIGINT) AS n, CAST(sum(v) AS BIGINT) AS s FROM ({W.synth_sql(d, m, variant)}) t GROUP BY g, {b}"
    steps, keys = [f"s0 AS ({cells})", "r AS (SELECT a.b1 AS lo, b.b1 AS hi FROM (SELECT DISTINCT b1 FROM s0) a JOIN (SELECT DISTINCT b1 FROM s0) b ON a.b1 <= b.b1)"], []
    for k in range(1, d + 1):
        rest = "".join(f", b{j}" for j in range(k + 1, d + 1))
        old = "".join(f", {x}" for x in keys)
        steps.append(f"s{k} AS (SELECT g{old}, r.lo AS lo{k}, r.hi AS hi{k}{rest}, sum(n) AS n, sum(s) AS s FROM s{k - 1} JOIN r ON b{k} BETWEEN r.lo AND r.hi GROUP BY g{old}, r.lo, r.hi{rest})")
        keys += [f"lo{k}", f"hi{k}"]
    ks = ", ".join(keys)
    full = " AND ".join(f"lo{k} = 0 AND hi{k} = {W.BINS - 1}" for k in range(1, d + 1))
    return f"""WITH {', '.join(steps)} SELECT {ks}, round(influence, 4) AS influence FROM (SELECT {ks},
      {lam} * sum(CASE WHEN g < 5 THEN s / pow(n, {c}) ELSE 0 END) / 5 - {1 - lam} * max(CASE WHEN g >= 5 THEN abs(s / pow(n, {c})) ELSE 0 END) AS influence
      FROM s{d} WHERE NOT ({full}) GROUP BY {ks}) x ORDER BY influence DESC, {ks} LIMIT {top}"""


def accuracy_sql(d: int, m: str, cs, variant: str = "") -> str:
    """Precision, recall and F of the exhaustive box of each c against both truths."""
    boxes = " UNION ALL ".join(f"SELECT CAST({c} AS DOUBLE) AS c, * FROM ({exhaustive_sql(d, m, c, variant)}) x{k}" for k, c in enumerate(cs))
    hit = " AND ".join(f"t.b{k} BETWEEN x.lo{k} AND x.hi{k}" for k in range(1, d + 1))
    return f"""WITH t AS (SELECT * FROM ({W.synth_sql(d, m, variant)}) z WHERE g < 5), x AS ({boxes}),
      n AS (SELECT c, influence, count(*) FILTER ({hit}) AS m, count(*) FILTER (is_outer) AS t1, count(*) FILTER (is_inner) AS t2,
        count(*) FILTER (({hit}) AND is_outer) AS b1, count(*) FILTER (({hit}) AND is_inner) AS b2 FROM x CROSS JOIN t GROUP BY c, influence)
      SELECT c, truth, influence, round(b / m, 6) AS precision, round(b / t, 6) AS recall, round(2.0 * b / (m + t), 6) AS f
      FROM (SELECT c, 'is_outer' AS truth, influence, m, t1 AS t, b1 AS b FROM n UNION ALL SELECT c, 'is_inner', influence, m, t2, b2 FROM n) y"""


def scores(session: Session, preds: list[Predicate], truths=TRUTHS) -> list[dict]:
    """Precision, recall and F of each predicate against each truth, by one pass over the outliers' rows."""
    rows, texts = marked(session.df.where("label = 'outlier'"), preds)
    cols = [F.count(F.when(F.col(t), 1)).alias(f"t_{t}") for t in truths]
    for k, text in enumerate(texts):
        hit = F.expr(f"coalesce({text}, FALSE)")
        cols += [F.count(F.when(hit, 1)).alias(f"m{k}"), *(F.count(F.when(hit & F.col(t), 1)).alias(f"b{k}_{t}") for t in truths)]
    got = rows.agg(*cols).first()
    out = []
    for k in range(len(preds)):
        one = {}
        for t in truths:
            m, n, b = got[f"m{k}"], got[f"t_{t}"], got[f"b{k}_{t}"]
            one[t] = (b / m if m else 0.0, b / n if n else 0.0, 2 * b / (m + n) if m + n else 0.0)
        out.append(one)
    return out


def frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def cubes(spark, sf, d=2, m="E", variant="", units=True, **options) -> Session:
    spec, labels = W.synth(spark, sf, d, m, variant, units)
    return Session(spec, labels, [f"{'b' if units else 'm'}{k}" for k in range(1, d + 1)], **options)


def best(session: Session, c: float, method: str, **options) -> search.Found:
    return session.explain(c, method, **options).ranked[0]


def accuracy_by_c(spark, session: Session, method: str, cs, **options) -> DataFrame:
    found = [best(session, c, method, **options) for c in cs]
    rows = [(float(c), t, float(f.influence), *map(float, s[t])) for c, f, s in zip(cs, found, scores(session, [f.pred for f in found]), strict=True) for t in TRUTHS]
    return frame(spark, rows, "c double, truth string, influence double, precision double, recall double, f double").select("c", "truth", F.round("influence", 4).alias("influence"), *(F.round(x, 6).alias(x) for x in ("precision", "recall", "f")))


# --- optimal boxes and their accuracy by c ----------------------------------------------------------------------------
for _d, _m in ((2, "E"), (2, "H")):

    @query(f"accuracy_exhaustive_{_d}{_m.lower()}", accuracy_sql(_d, _m, CS))
    def accuracy_exhaustive(spark, sf, d=_d, m=_m):
        return accuracy_by_c(spark, cubes(spark, sf, d, m), "exhaustive", CS)

    @query(f"accuracy_bottomup_{_d}{_m.lower()}", accuracy_sql(_d, _m, CS))
    def accuracy_bottomup(spark, sf, d=_d, m=_m):
        return accuracy_by_c(spark, cubes(spark, sf, d, m), "bottomup", CS, prune="off")

    @query(f"accuracy_tree_{_d}{_m.lower()}")
    def accuracy_tree(spark, sf, d=_d, m=_m):
        return accuracy_by_c(spark, cubes(spark, sf, d, m, units=False), "tree", CS)


CS3 = (0.1, 0.5)
for _m in "EH":

    @query(f"accuracy_exhaustive_3{_m.lower()}", accuracy_sql(3, _m, CS3))
    def accuracy_exhaustive3(spark, sf, m=_m):
        return accuracy_by_c(spark, cubes(spark, sf, 3, m), "exhaustive", CS3)


# --- accuracy of all searches by dimensions and difficulty ------------------------------------------------------------
def compared(spark, sf, d: int, m: str, cs) -> DataFrame:
    """(method, c, influence, f_outer, f_inner, seconds) of the three searches."""
    units, raw = cubes(spark, sf, d, m), cubes(spark, sf, d, m, units=False)
    rows = []
    for method, session, options in (("exhaustive", units, {}), ("bottomup", units, {"prune": "off"}), ("tree", raw, {})):
        found, took = [], []
        for c in cs:
            start = time.time()
            found.append(best(session, c, method, **options))
            took.append(time.time() - start)
        rows += [(method, float(c), float(f.influence), s["is_outer"][2], s["is_inner"][2], t) for c, f, s, t in zip(cs, found, scores(session, [f.pred for f in found]), took, strict=True)]
    return frame(spark, rows, "method string, c double, influence double, f_outer double, f_inner double, seconds double")


for _d in (2, 3, 4):
    for _m in "EH":

        @query(f"compare_searches_{_d}{_m.lower()}")
        def compare_searches(spark, sf, d=_d, m=_m):
            return compared(spark, sf, d, m, (0.1, 0.5) if d < 4 else (0.5,))


# --- cost -------------------------------------------------------------------------------------------------------------
@query("cost_by_dims_and_c")
def cost_by_dims_and_c(spark, sf):
    """Seconds and scored predicates of each search in two and three dimensions by c (Easy, clipped at zero, so that the
    safe pruning applies). The searches share the labelled rows alone, and every answer makes its own tables; trees do not
    depend on c, so they are grown once, and their seconds count in each answer (by rising c, no merger starts warm)."""
    rows = []
    for d in (2, 3):
        for units, methods in ((True, ("exhaustive", "bottomup")), (False, ("tree",))):
            session = cubes(spark, sf, d, "E", "POS", units, reuse=not units)
            for c in (0.0, 0.1, 0.5):
                for method in methods:
                    start = time.time()
                    got = session.explain(c, method)
                    took = time.time() - start if units else got.metrics["grow_seconds"] + got.metrics["seconds"]
                    rows.append((d, c, method, took, int(got.metrics.get("scored", 0)), int(got.metrics.get("pruned", 0)), float(got.ranked[0].influence)))
            session.close()
    return frame(spark, rows, "d int, c double, method string, seconds double, scored long, pruned long, influence double")


@query("cost_by_rows")
def cost_by_rows(spark, sf):
    """Seconds by rows of a group, from 500 to 10,000, at c = 0.1, on generated cubes of two dimensions."""
    from .sources.cubes import PlantedCubes

    spark.dataSource.register(PlantedCubes)
    rows = []
    for n in (500, 1000, 2000, 5000, 10_000):
        df = spark.read.format("planted_cubes").options(groups=10, rows=n, dims=2, mean=80).load()
        spec, labels = QuerySpec(df, "g", Sum(), "v", ("a1", "a2")), Labels({k: 1.0 for k in range(5)}, list(range(5, 10)))
        for method in ("exhaustive", "bottomup", "tree"):
            start = time.time()
            session = Session(spec, labels, ["a1", "a2"])
            got = session.explain(0.1, method, **({"prune": "off"} if method == "bottomup" else {}))
            rows.append((10 * n, method, time.time() - start, float(got.ranked[0].influence)))
            session.close()
    return frame(spark, rows, "rows long, method string, seconds double, influence double")


@query("cost_of_calm_normals")
def cost_of_calm_normals(spark, sf):
    """The tree on normal values with and without noise: levels, rows read, leaves, seconds."""
    rows = []
    for variant in ("", "ZV"):
        session = cubes(spark, sf, 2, "E", variant, units=False)
        got = session.explain(0.1, "tree")
        rows.append((variant or "noisy", got.metrics["levels"], got.metrics["rows_read"], got.metrics["leaves"], float(got.metrics["grow_seconds"]), scores(session, [got.ranked[0].pred])[0]["is_outer"][2]))
    return frame(spark, rows, "normals string, levels int, rows_read long, leaves int, seconds double, f_outer double")


# --- best so far over time --------------------------------------------------------------------------------------------
@query("convergence_2h")
def convergence(spark, sf):
    """Each new best of the exhaustive search by complexity, with its accuracy, for some values of c."""
    session = cubes(spark, sf, 2, "H")
    rows = []
    for c in (0.0, 0.1, 0.5):
        got = session.explain(c, "anytime")
        parsed = [box_of(p) for _, p, _ in got.trace]
        for k, ((t, p, s), acc) in enumerate(zip(got.trace, scores(session, parsed), strict=True)):
            rows.append((c, k, t, p, float(s), acc["is_outer"][2], acc["is_inner"][2]))
    return frame(spark, rows, "c double, step int, elapsed double, predicate string, influence double, f_outer double, f_inner double")


def box_of(text: str) -> Predicate:
    """A predicate of closed ranges from its own SQL text."""
    import re

    return Predicate.of(**{a: Interval(int(lo), int(hi)) for a, lo, hi in re.findall(r"\((\w+) >= (-?\d+) AND \w+ <= (-?\d+)\)", text)})


# --- reuse ------------------------------------------------------------------------------------------------------------
SWEEP = (0.5, 0.4, 0.3, 0.2, 0.1, 0.0)


@query("session_sweep", " UNION ALL ".join(f"SELECT CAST({c} AS DOUBLE) AS c, * FROM ({exhaustive_sql(2, 'E', c)}) x{k}" for k, c in enumerate(SWEEP)))
def session_sweep(spark, sf):
    """The bottom-up search by one session for all values of c: the exact best of each."""
    session, rows = cubes(spark, sf), []
    for c in SWEEP:
        got = best(session, c, "bottomup", prune="off")
        ends = [got.pred.by.get(a, Interval(0, W.BINS - 1)) for a in ("b1", "b2")]
        rows.append((c, *(int(x) for q in ends for x in (q.lo, q.hi)), float(got.influence)))
    return frame(spark, rows, "c double, lo1 int, hi1 int, lo2 int, hi2 int, influence double").withColumn("influence", F.round("influence", 4))


@query("reuse_on_off")
def reuse_on_off(spark, sf):
    """The tree and its merger over falling c, with and without what earlier values left."""
    rows = []
    for reuse in (True, False):
        session = cubes(spark, sf, 2, "E", units=False, reuse=reuse)
        for c in SWEEP:
            start = time.time()
            got = session.explain(c, "tree")
            rows.append((reuse, c, time.time() - start, int(got.metrics["scored"]), float(got.ranked[0].influence)))
    return frame(spark, rows, "reuse boolean, c double, seconds double, scored long, influence double")


# --- the printed pruning and sampling ---------------------------------------------------------------------------------
@query("prune_printed_loss")
def prune_printed_loss(spark, sf):
    """Both printed rules against no pruning, by c: units dropped, and the influence that is left of the best."""
    session, rows = cubes(spark, sf), []
    for c in CS:
        full = best(session, c, "exhaustive")
        got = session.explain(c, "bottomup", prune="printed", check=False)
        rows.append((float(c), int(got.metrics["units"]), int(got.metrics["pruned"]), float(got.ranked[0].influence / full.influence)))
    return frame(spark, rows, "c double, units long, pruned long, share_of_best double")


@query("sampling_effect")
def sampling_effect(spark, sf):
    """The tree on all rows, on one uniform rate, and with children sampled by their share of the influence."""
    rows = []
    for name, options in (("all rows", {}), ("uniform", {"epsilon": 0.01, "by_influence": False}), ("by influence", {"epsilon": 0.01})):
        session = cubes(spark, sf, 2, "E", units=False)
        got = session.explain(0.2, "tree", **options)
        rows.append((name, int(got.metrics["rows_read"]), int(got.metrics["leaves"]), float(got.ranked[0].influence), scores(session, [got.ranked[0].pred])[0]["is_outer"][2]))
    return frame(spark, rows, "sampling string, rows_read long, leaves int, influence double, f_outer double")


@query("dense_subspaces_2e", f"""WITH t AS ({W.synth_sql(2, 'E')}), u AS (SELECT b1, b2, count(*) AS n FROM t GROUP BY b1, b2)
  SELECT CAST(count(*) AS BIGINT) AS units, CAST(sum(n) AS BIGINT) AS covered FROM u WHERE n >= 30 AND b1 IN (SELECT b1 FROM t GROUP BY b1 HAVING count(*) >= 30) AND b2 IN (SELECT b2 FROM t GROUP BY b2 HAVING count(*) >= 30)""")
def dense(spark, sf):
    """The classic search: what its merged two-dimensional subspaces cover."""
    session = cubes(spark, sf)
    found = [n for s, _, n in lattice.dense_subspaces(session.df, session.domain, 30) if len(s) == 2]
    wide = baselines.dense_units(session.df, ["b1", "b2"], 30)
    return wide.agg(F.count("*").alias("units")).withColumn("covered", F.lit(sum(found)).cast("long"))


# --- sensors ----------------------------------------------------------------------------------------------------------
SENSORS = {"sen1": (12, 15, 20, 39, 13), "sen2": (3, 18, 60, 197, 21)}


def sensor_best_sql(name: str, c: float) -> str:
    hours, failing, first, last, normal = SENSORS[name]
    rows = f"SELECT b AS g, v AS val, s, k10 FROM ({W.sensor_sql(hours, failing, first, last)}) t WHERE b BETWEEN {first} AND {last} OR b < {normal}"
    labels = f"SELECT DISTINCT b AS g, b >= {first} AS out, 1 AS v FROM ({W.sensor_sql(hours, failing, first, last)}) t WHERE b BETWEEN {first} AND {last} OR b < {normal}"
    return best_sql(rows, labels, "stddev", {"s": "value", "k10": "run"}, c, select="coalesce(is_s, -1) AS s", digits=2)


def sensors(spark, sf, name: str) -> Session:
    spec, labels = W.sensor(spark, sf, *SENSORS[name])
    return Session(spec, labels, ["s", "k10"], kinds={"s": "discrete"})


for _name in SENSORS:
    for _c in (0, 0.5, 1):

        @query(f"{_name}_exhaustive_c{str(_c).replace('.', '')}", sensor_best_sql(_name, _c))
        def sensor_exhaustive(spark, sf, name=_name, c=_c):
            got = best(sensors(spark, sf, name), c, "exhaustive", max_values=1)
            s = next(iter(got.pred.by["s"].items)) if "s" in got.pred.by else -1
            return frame(spark, [(int(s), float(got.influence))], "s int, influence double").withColumn("influence", F.round("influence", 2))

    @query(f"{_name}_tree")
    def sensor_tree(spark, sf, name=_name):
        """The tree by c: its answer, and its share of the exhaustive search's influence."""
        session, rows = sensors(spark, sf, name), []
        for c in (1.0, 0.5, 0.2, 0.0):
            got, full = best(session, c, "tree"), best(session, c, "exhaustive", max_values=1)
            rows.append((c, got.pred.to_sql(), float(got.influence), float(got.influence / full.influence)))
        return frame(spark, rows, "c double, predicate string, influence double, share_of_best double")

    @query(f"{_name}_describe")
    def sensor_describe(spark, sf, name=_name):
        session = sensors(spark, sf, name)
        got = best(session, 1.0, "exhaustive", max_values=1)
        return scorer.describe(session.df, got.pred).withColumn("predicate", F.lit(got.pred.to_sql()))


# --- spending ---------------------------------------------------------------------------------------------------------
def spending(spark, sf, **options) -> Session:
    spec, labels = W.spending(spark, sf)
    return Session(spec, labels.without_empty_holdouts(spec), list(W.SPENDING_DIMS), kinds={"o_custkey": "discrete", "p_size": "discrete"}, most_values=MOST_CODES, **options)


def clause_pairs_sql(c: float, most: int) -> str:
    """The best conjunction of `most` single values at most over all twelve attributes, by grouping sets."""
    import itertools

    dims = W.SPENDING_DIMS
    sets = ", ".join("(w, " + ", ".join(s) + ")" for k in range(1, most + 1) for s in itertools.combinations(dims, k))
    ids = ", ".join(f"grouping({a}) AS g_{a}" for a in dims)
    return f"""WITH t AS (SELECT * FROM ({W.spending_sql()}) x WHERE w BETWEEN 240 AND 266 OR w BETWEEN 280 AND 286),
      p AS (SELECT w, {', '.join(dims)}, {ids}, count(*) AS n, sum(v) AS s FROM t GROUP BY GROUPING SETS ({sets}))
      SELECT round(max(influence), 2) AS influence FROM (SELECT {', '.join(dims)}, {', '.join('g_' + a for a in dims)},
        0.5 * sum(CASE WHEN w >= 280 THEN s / pow(n, {c}) ELSE 0 END) / 7 - 0.5 * max(CASE WHEN w < 280 THEN abs(s / pow(n, {c})) ELSE 0 END) AS influence FROM p GROUP BY ALL) y"""


for _c in (0, 0.5, 1):

    @query(f"exp12_exhaustive_pairs_c{str(_c).replace('.', '')}", clause_pairs_sql(_c, 2))
    def exp_pairs(spark, sf, c=_c):
        got = best(spending(spark, sf), c, "exhaustive", max_clauses=2, max_values=1)
        return frame(spark, [(float(got.influence),)], "influence double").withColumn("influence", F.round("influence", 2))


def spending_by(spark, sf, method: str, **options) -> DataFrame:
    """The answer by c with its accuracy against the planted rows and against the large amounts (a tenth of the largest)."""
    session, found = spending(spark, sf), []
    cs = (1.0, 0.5, 0.2, 0.0)
    for c in cs:
        found.append(best(session, c, method, **options))
    top = session.df.agg(F.max("val")).first()[0]
    session.df = session.df.withColumn("large", F.col("val") > top / 10)
    rows = [(c, f.pred.to_sql(), float(f.influence), *map(float, s["planted"]), *map(float, s["large"])) for c, f, s in zip(cs, found, scores(session, [f.pred for f in found], ("planted", "large")), strict=True)]
    return frame(spark, rows, "c double, predicate string, influence double, precision double, recall double, f double, precision_large double, recall_large double, f_large double")


@query("exp12_bottomup")
def exp_bottomup(spark, sf):
    return spending_by(spark, sf, "bottomup", max_clauses=3)


@query("exp12_tree")
def exp_tree(spark, sf):
    return spending_by(spark, sf, "tree")


# --- natural workloads, searched --------------------------------------------------------------------------------------
LABEL_TOP = "SELECT g, k <= {out} AS out, 1 AS v FROM (SELECT g, row_number() OVER (ORDER BY res DESC, g) AS k, row_number() OVER (ORDER BY res, g) AS j FROM (SELECT g, {agg}(val) AS res FROM ({rows}) z GROUP BY g) y) x WHERE k <= {out} OR j <= {hold}"


def natural_sql(rows: str, agg: str, out: int, hold: int, dims: dict[str, str], c: float, cont: tuple[str, ...] = ()) -> str:
    labels = LABEL_TOP.format(out=out, hold=hold, agg=agg, rows=rows)
    kept = f"SELECT r.* FROM ({rows}) r SEMI JOIN ({labels}) l USING (g)"
    for a in cont:
        kept = binned(kept, a)
    return best_sql(kept, labels, agg, dims, c, select="1 AS one", digits=6)


def natural(spark, df: DataFrame, dims: list[str], out: int, hold: int, c: float, agg=None, kinds=None, **options) -> DataFrame:
    spec = QuerySpec(df, "g", agg or Avg(), "val", tuple(dims))
    session = Session(spec, label_top_k(spec.result(), out, hold), dims, kinds=kinds)
    got = best(session, c, "exhaustive", **options)
    return frame(spark, [(1, float(got.influence))], "one int, influence double").withColumn("influence", F.round("influence", 6))


DOC_ROWS = "SELECT source AS g, toxic AS val, lang, quality, n_chars FROM @documents@ d JOIN @labels@ l ON d.doc_id = l.doc_id WHERE source IS NOT NULL"


@query("docs_toxic_why", natural_sql(DOC_ROWS, "avg", 2, 5, {"lang": "value", "quality": "run", "b_n_chars": "run"}, 0.5, ("n_chars",)))
def docs_toxic_why(spark, sf):
    """Which documents make the two most toxic sources toxic, against the five least toxic ones?"""
    docs, labels = table(spark, sf, "documents").drop("text"), table(spark, sf, "labels")
    df = docs.join(labels, "doc_id").where("source IS NOT NULL").select(F.col("source").alias("g"), F.col("toxic").alias("val"), "lang", "quality", "n_chars")
    return natural(spark, df, ["lang", "quality", "n_chars"], 2, 5, 0.5, kinds={"n_chars": "continuous"}, max_values=1)


TURN_ROWS = "SELECT turn AS g, length(text) AS val, role, len(string_split(text, ' ')) AS words, CAST(instr(text, chr(10)) > 0 AS INT) AS lines FROM @conversations@ WHERE text IS NOT NULL"


@query("turns_length_why", natural_sql(TURN_ROWS, "avg", 1, 2, {"role": "value", "lines": "run", "b_words": "run"}, 0.2, ("words",)))
def turns_length_why(spark, sf):
    """What makes the texts of the longest turn long, against the two shortest ones?"""
    df = table(spark, sf, "conversations").where("text IS NOT NULL").select(F.col("turn").alias("g"), F.length("text").alias("val"), "role", F.size(F.split("text", " ", -1)).alias("words"), F.expr("CAST(instr(text, chr(10)) > 0 AS INT)").alias("lines"))
    return natural(spark, df, ["role", "lines", "words"], 1, 2, 0.2, kinds={"words": "continuous"}, max_values=1)


PAGE_ROWS = r"SELECT split_part(split_part(url, '/', 3), '?', 1) AS g, length(html) AS val, split_part(split_part(url, '/', 4), '?', 1) AS path, CAST(instr(url, '?') > 0 AS INT) AS has_query, length(html) - length(replace(html, '<', '')) AS tags FROM @pages@ WHERE html IS NOT NULL AND url IS NOT NULL"


@query("pages_length_why", natural_sql(PAGE_ROWS, "avg", 2, 3, {"has_query": "run", "b_tags": "run"}, 0.2, ("tags",)))
def pages_length_why(spark, sf):
    """Which pages make the two hosts of the longest pages long?"""
    url = "split_part(split_part(url, '/', {}), '?', 1)"
    df = table(spark, sf, "pages").where("html IS NOT NULL AND url IS NOT NULL").select(F.expr(url.format(3)).alias("g"), F.length("html").alias("val"), F.expr(url.format(4)).alias("path"), F.expr("CAST(instr(url, '?') > 0 AS INT)").alias("has_query"), F.expr("length(html) - length(replace(html, '<', ''))").alias("tags"))
    return natural(spark, df, ["has_query", "tags"], 2, 3, 0.2, kinds={"tags": "continuous"})


EMB_ROWS = "SELECT vec_id % 10 AS g, label AS val, CAST(embedding[1] AS DOUBLE) AS e1, CAST(embedding[2] AS DOUBLE) AS e2 FROM @embeddings@"


@query("embeddings_label_why", natural_sql(EMB_ROWS, "avg", 2, 4, {"b_e1": "run", "b_e2": "run"}, 0.5, ("e1", "e2")))
def embeddings_label_why(spark, sf):
    df = table(spark, sf, "embeddings").select((F.col("vec_id") % 10).alias("g"), F.col("label").alias("val"), *(F.element_at("embedding", k).cast("double").alias(f"e{k}") for k in (1, 2)))
    return natural(spark, df, ["e1", "e2"], 2, 4, 0.5)


@query("embeddings_rank_dims", "SELECT 'e' || k AS dim, round(abs(s), 6) AS score FROM (SELECT k, corr(CAST(embedding[k] AS DOUBLE), CAST(label AS DOUBLE)) AS s FROM embeddings, range(1, 65) r(k) GROUP BY k) x")
def embeddings_rank_dims(spark, sf):
    """All 64 dimensions by their correlation with the label, in one pass."""
    df = table(spark, sf, "embeddings").select("label", *(F.element_at("embedding", k).cast("double").alias(f"e{k}") for k in range(1, 65)))
    return D.rank_dims(df, [f"e{k}" for k in range(1, 65)], "label").withColumn("score", F.round("score", 6))


CHANGE_ROWS = "SELECT CAST(@days(DATE '2024-01-01',ts)@ AS INT) AS g, value AS val, event_type, CAST(@json_k(props)@ ~/ 10 AS INT) AS k10 FROM @events@"
LAST_TWO = f"SELECT g, g = (SELECT max(g) FROM ({CHANGE_ROWS}) a) AS out, CASE WHEN (SELECT count(*) FILTER (g = m) >= count(*) FILTER (g = m - 1) FROM (SELECT g, max(g) OVER () AS m FROM ({CHANGE_ROWS}) b) e) THEN 1 ELSE -1 END AS v FROM (SELECT DISTINCT g FROM ({CHANGE_ROWS}) c) d WHERE g >= (SELECT max(g) - 1 FROM ({CHANGE_ROWS}) h)"


@query("what_changed", best_sql(CHANGE_ROWS, LAST_TWO, "count", {"event_type": "value", "k10": "run"}, 0.2, select="1 AS one", digits=6))
def what_changed(spark, sf):
    """What changed since yesterday: the last day's count is the outlier, in the direction of the change, the day before
    is normal."""
    df = W.run(spark, sf, CHANGE_ROWS)
    spec = QuerySpec(df, "g", Count(), "val", ("event_type", "k10"))
    days = {r.g: r.res for r in spec.result().orderBy(F.desc("g")).limit(2).collect()}
    last = max(days)
    session = Session(spec, Labels({last: 1.0 if days[last] >= days[last - 1] else -1.0}, [last - 1]), ["event_type", "k10"])
    got = best(session, 0.2, "exhaustive", max_values=1)
    return frame(spark, [(1, float(got.influence))], "one int, influence double").withColumn("influence", F.round("influence", 6))


COST_ROWS = """SELECT CAST(extract(month FROM o_orderdate) AS INT) AS g, CAST(round(o_totalprice * 100) AS BIGINT) * CASE WHEN c_mktsegment = 'MACHINERY' AND o_orderpriority = '1-URGENT' AND o_custkey % 7 = 0 THEN 8 ELSE 1 END AS val,
  c_mktsegment, o_orderpriority FROM @orders@ JOIN @customer@ ON o_custkey = c_custkey"""


@query("cost_why", natural_sql(COST_ROWS, "avg", 3, 4, {"c_mktsegment": "value", "o_orderpriority": "value"}, 0.5))
def cost_why(spark, sf):
    """Which orders make the costliest months costly?"""
    df = W.run(spark, sf, COST_ROWS)
    return natural(spark, df, ["c_mktsegment", "o_orderpriority"], 3, 4, 0.5, max_values=1)


@query("provenance_shrunk", f"""WITH t AS (SELECT * FROM ({W.synth_sql(2, 'E')}) z WHERE g < 5), x AS ({exhaustive_sql(2, 'E', 0.5)})
  SELECT CAST(count(*) AS BIGINT) AS all_rows, CAST(count(*) FILTER (b1 BETWEEN lo1 AND hi1 AND b2 BETWEEN lo2 AND hi2) AS BIGINT) AS explained_rows FROM t CROSS JOIN x""")
def provenance_shrunk(spark, sf):
    """The outliers' whole provenance against the rows of its explanation."""
    session = cubes(spark, sf)
    got = best(session, 0.5, "exhaustive")
    return session.df.where("label = 'outlier'").agg(F.count("*").alias("all_rows"), F.count(F.when(got.pred.to_column(), 1)).alias("explained_rows"))


@query("profile_events", "SELECT CAST(min(value) AS DOUBLE) AS lo, CAST(max(value) AS DOUBLE) AS hi, count(DISTINCT event_type) AS n FROM events")
def profile_events(spark, sf):
    got = profile(table(spark, sf, "events"), ["value", "event_type"])
    return frame(spark, [(got["value"].lo, got["value"].hi, got["event_type"].size)], "lo double, hi double, n long")


@query("regression_tree_leaves", f"SELECT CAST(count(*) AS BIGINT) AS n, CAST(sum(v) AS BIGINT) AS s FROM ({W.synth_sql(2, 'E')}) t WHERE g < 5")
def regression_tree(spark, sf):
    """A plain tree on the values of the outliers' rows: its leaves partition them (counts and sums add up)."""
    session = cubes(spark, sf, units=False)
    rows = session.df.where("label = 'outlier'").select("val", "m1", "m2")
    trees = baselines.regression_tree(rows, "val", session.domain, max_depth=(5, 1))
    leaf = F.expr(trees.route(0, str)).alias("leaf")
    from .tree import coded

    per = coded(rows, session.domain).groupBy(leaf).agg(F.count("*").alias("n"), F.sum("val").alias("s"))
    return per.agg(F.sum("n").alias("n"), F.sum("s").alias("s"))


@query("subset_enumeration")
def subset_enumeration(spark, sf):
    """The few-rows strawman against the greedy prefix of rows by influence: SUM and AVG of the lines of six orders."""
    orders = table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n")).where("n BETWEEN 6 AND 12").orderBy("l_orderkey").limit(6)
    lines = table(spark, sf, "lineitem").join(F.broadcast(orders), "l_orderkey").selectExpr("l_orderkey", "l_quantity AS val").collect()
    rows = []
    for k in sorted({r.l_orderkey for r in lines}):
        x = sorted(r.val for r in lines if r.l_orderkey == k)
        df = spark.createDataFrame([(1, "outlier", 1.0, v) for v in x], "g int, label string, v double, val double")
        for agg, fn in ((Sum(), np.sum), (Avg(), np.mean)):
            greedy = scorer.responsible_set(df, agg, c=1.0).agg(F.max("prefix_inf")).first()[0]
            rows.append((k, agg.name, float(baselines.subset_enum(x, fn, 1.0)[0]), float(greedy)))
    return frame(spark, rows, "order long, agg string, best_subset double, greedy_prefix double")
