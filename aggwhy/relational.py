"""Queries for the operators around the methods, in DataFrame functions and the library's own operators, each with SQL
for the checking engine."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import functions as fns
from . import workloads as W
from .aggregates import Max, Median, Min, Ratio, Stddev, Variance
from .attrs import profile, with_units
from .model import Interval, Predicate, QuerySpec, Values
from .operators import joins
from .plans import sql as plans_sql
from .registry import query, table
from .sources import formats
from .streaming import states


def put(name: str, sql: str, tables: str, fn) -> None:
    """A query of given tables: fn takes them in order."""

    @query(name, sql)
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return fn(*(table(spark, sf, t) for t in tables.split()))


def n(c: str = "n"):
    return F.count("*").alias(c)


# --- predicates, joins, sets ------------------------------------------------------------------------------------------
SIZES = Predicate.of(p_size=Interval(5, 20), p_type=Values(frozenset(["PROMO", "ECONOMY"])))
put("delete_keeps_nulls", "SELECT count(*) AS n FROM (SELECT CASE WHEN p_size > 10 THEN p_size END AS x FROM part) t WHERE NOT coalesce(x > 40, FALSE)", "part", lambda p: p.select(F.when(F.col("p_size") > 10, F.col("p_size")).alias("x")).where(Predicate.of(x=Interval(41, 10**9)).complement()).agg(n()))
put("pred_conj", "SELECT count(*) AS n FROM part WHERE p_size BETWEEN 5 AND 20 AND p_type IN ('PROMO', 'ECONOMY') AND NOT (p_brand = 'Brand#11')", "part", lambda p: p.where(SIZES.to_column() & Predicate.of(p_brand=Values(frozenset(["Brand#11"]))).complement()).agg(n()))
put("pred_minus", "SELECT count(*) AS n FROM part WHERE p_size BETWEEN 5 AND 40 AND NOT (p_size BETWEEN 10 AND 20)", "part", lambda p: p.where(Predicate.of(p_size=Interval(5, 40)).to_column() & ~Predicate.of(p_size=Interval(10, 20)).to_column()).agg(n()))
put("join_star", "SELECT r_name, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name", "lineitem orders customer nation region", lambda li, o, c, na, r: li.select("l_orderkey").hint("merge").join(o.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(c.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(na.join(r, F.col("n_regionkey") == F.col("r_regionkey"))), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("r_name").agg(n()))
put("prov_semi", "SELECT count(*) AS n FROM orders o WHERE EXISTS (SELECT 1 FROM customer c WHERE c_custkey = o_custkey AND c_mktsegment = 'BUILDING')", "orders customer", lambda o, c: o.join(c.where("c_mktsegment = 'BUILDING'"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").agg(n()))
put("delete_anti", "SELECT count(*) AS n FROM orders o WHERE NOT EXISTS (SELECT 1 FROM customer c WHERE c_custkey = o_custkey AND c_mktsegment = 'BUILDING')", "orders customer", lambda o, c: o.join(c.where("c_mktsegment = 'BUILDING'"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").agg(n()))
put("what_if_full", "SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) AS before, coalesce(b.n, 0) AS after FROM (SELECT p_size AS k, count(*) AS n FROM part GROUP BY p_size) a FULL OUTER JOIN (SELECT p_size AS k, count(*) AS n FROM part WHERE p_type <> 'PROMO' GROUP BY p_size) b ON a.k = b.k", "part", lambda p: p.groupBy(F.col("p_size").alias("k")).agg(n("before")).join(p.where(Predicate.of(p_type=Values(frozenset(["PROMO"]))).complement()).groupBy(F.col("p_size").alias("k")).agg(n("after")), "k", "full").select("k", F.coalesce("before", F.lit(0)).alias("before"), F.coalesce("after", F.lit(0)).alias("after")))
put("set_union", "SELECT n_name AS x FROM nation UNION SELECT r_name FROM region", "nation region", lambda a, b: a.select(F.col("n_name").alias("x")).union(b.select("r_name")).distinct())
put("set_intersect", "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier", "customer supplier", lambda c, s: c.select(F.col("c_nationkey").alias("k")).intersect(s.select("s_nationkey")))
put("set_except", "SELECT p_partkey AS k FROM part EXCEPT SELECT l_partkey FROM lineitem", "part lineitem", lambda p, li: p.select(F.col("p_partkey").alias("k")).subtract(li.select("l_partkey")))

BOXES = ((2, 6, 1, 9), (0, 14, 3, 3), (7, 12, None, None), (4, 4, 4, 12))
BOX_SQL = " UNION ALL ".join(f"SELECT {k} AS box, {a} AS lo1, {b} AS hi1, {'NULL' if p is None else p} AS lo2, {'NULL' if q is None else q} AS hi2" for k, (a, b, p, q) in enumerate(BOXES))
BOX_COUNT = f"SELECT box, count(*) AS n, CAST(sum(v) AS BIGINT) AS s FROM ({W.synth_sql(2, 'E')}) t JOIN ({BOX_SQL}) b ON b1 BETWEEN lo1 AND hi1 AND (lo2 IS NULL OR b2 BETWEEN lo2 AND hi2) GROUP BY box"
for _name in ("score_range_join", "score_bin_join"):

    @query(_name, BOX_COUNT)
    def box_states(spark, sf, name=_name):
        """States of boxes from unit cells, by the broadcast range join or by the equality join on units."""
        cells = W.run(spark, sf, W.synth_sql(2, "E")).groupBy("b1", "b2").agg(n(), F.sum("v").alias("s"))
        boxes = spark.createDataFrame([(k, *b) for k, b in enumerate(BOXES)], "box int, lo_b1 int, hi_b1 int, lo_b2 int, hi_b2 int")
        join = joins.range_join if name == "score_range_join" else joins.bin_join
        return join(cells, boxes, ["b1", "b2"]).groupBy("box").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))


put(
    "events_in_window",
    "SELECT w.event_id AS start_id, count(*) AS n FROM events w JOIN events e ON e.ts >= w.ts AND e.ts < w.ts + INTERVAL 30 MINUTE WHERE w.event_type = 'purchase' GROUP BY w.event_id",
    "events",
    lambda e: joins.interval_join(e.select(F.col("ts").cast("timestamp").alias("at"), "event_id"), "at", e.where("event_type = 'purchase'").select(F.col("event_id").alias("start_id"), F.col("ts").cast("timestamp").alias("start"), (F.col("ts").cast("timestamp") + F.expr("INTERVAL 30 MINUTES")).alias("end")), "start", "end", 1800).groupBy("start_id").agg(n()),
)
put(
    "asof_holdout",
    "SELECT o.event_id, max(h.event_id) AS last FROM events o JOIN events h ON h.user_id = o.user_id AND h.event_type = 'view' AND h.event_id < o.event_id WHERE o.event_type <> 'view' GROUP BY o.event_id",
    "events",
    lambda e: joins.as_of(e.where("event_type <> 'view'").select("user_id", "event_id", "event_type"), e.where("event_type = 'view'").select("user_id", "event_id", F.col("event_id").alias("last")), "user_id", "event_id", "last").where("last IS NOT NULL").select("event_id", "last"),
)


@query("enum_ranges", "SELECT l_returnflag, a.range AS lo, b.range AS hi FROM (SELECT l_returnflag, count(DISTINCT l_linenumber) AS bins FROM lineitem GROUP BY l_returnflag) t, range(100) a, range(100) b WHERE a.range <= b.range AND b.range < bins")
def enum_ranges(spark, sf):
    """Every run of the line numbers of each return flag."""
    plans_sql.register(spark)
    return spark.sql("SELECT l_returnflag, CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi FROM (SELECT l_returnflag, CAST(count(DISTINCT l_linenumber) AS INT) AS bins FROM {lineitem} GROUP BY l_returnflag), LATERAL unit_ranges(bins)", lineitem=table(spark, sf, "lineitem"))


def hulls(spark, sf) -> list[tuple[str, Predicate]]:
    """The hull of each return flag's rows: quantities, and (not for N) the status; by flag."""
    got = table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.sort_array(F.collect_set("l_linestatus")).alias("status")).orderBy("l_returnflag").collect()
    status = lambda r: {} if r.l_returnflag == "N" else {"l_linestatus": Values(frozenset(r.status))}
    return [(r.l_returnflag, Predicate.of(l_quantity=Interval(int(r.lo), int(r.hi)), **status(r))) for r in got]


HULLS = "SELECT CAST(row_number() OVER (ORDER BY l_returnflag) - 1 AS INT) AS pred_id, l_returnflag, CAST(min(l_quantity) AS BIGINT) AS lo, CAST(max(l_quantity) AS BIGINT) AS hi, count(DISTINCT l_linestatus) AS n, array_to_string(list_sort(list(DISTINCT '''' || l_linestatus || '''')), ', ') AS status FROM lineitem GROUP BY l_returnflag"


@query("udtf_clauses", f"SELECT pred_id, 'l_quantity >= ' || lo || ' AND l_quantity <= ' || hi AS clause FROM ({HULLS}) h UNION ALL SELECT pred_id, 'l_linestatus IN (' || status || ')' FROM ({HULLS}) i WHERE l_returnflag <> 'N'")
def udtf_clauses(spark, sf):
    plans_sql.register(spark)
    fns.predicates_frame(spark, [p for _, p in hulls(spark, sf)]).createOrReplaceTempView("named_predicates")
    return spark.sql("SELECT pred_id, c.clause FROM named_predicates, LATERAL explain_clauses(predicate) c")


@query("clause_maps", f"SELECT pred_id, CASE WHEN l_returnflag = 'N' THEN 1 ELSE 2 END AS clauses, CAST(hi - lo AS DOUBLE) AS width FROM ({HULLS}) h")
def clause_maps(spark, sf):
    return fns.predicates_frame(spark, [p for _, p in hulls(spark, sf)]).select("pred_id", F.size("clauses").alias("clauses"), fns.width_of(F.col("clauses"), "l_quantity").alias("width"))


put("black_box_clause", "SELECT count(*) AS n FROM part WHERE p_size % 7 = 3", "part", lambda p: p.where(fns.black_box_clause(lambda x: x % 7 == 3)(F.col("p_size"))).agg(n()))
put("black_box_aggregate", "SELECT l_returnflag, round(max(l_quantity) - min(l_quantity), 6) AS r FROM lineitem GROUP BY l_returnflag", "lineitem", lambda li: li.groupBy("l_returnflag").agg(F.round(fns.black_box_aggregate(lambda x: x.max() - x.min())("l_quantity"), 6).alias("r")))

# --- aggregates -------------------------------------------------------------------------------------------------------


def q():
    return F.col("l_quantity")


put("agg_by_returnflag", "SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS s, round(avg(l_quantity), 6) AS a, min(l_quantity) AS lo, max(l_quantity) AS hi, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS vp FROM lineitem GROUP BY l_returnflag", "lineitem", lambda li: li.groupBy("l_returnflag").agg(n(), F.round(F.sum(q()), 2).alias("s"), F.round(F.avg(q()), 6).alias("a"), F.min(q()).alias("lo"), F.max(q()).alias("hi"), F.round(Stddev().result(q()), 6).alias("sd"), F.round(Variance(0).result(q()), 6).alias("vp")))
for _agg, _sql in ((Median(), "median(l_quantity)"), (Max(), "max(l_quantity)"), (Min(), "min(l_quantity)"), (Ratio("l_discount"), "sum(l_quantity) / sum(l_discount)"), (Stddev(0), "stddev_pop(l_quantity)"), (Variance(1), "var_samp(l_quantity)")):
    put(f"agg_{_agg.name}{'_pop' if getattr(_agg, 'ddof', 1) == 0 else ''}", f"SELECT l_returnflag AS g, round({_sql}, 6) AS res FROM lineitem GROUP BY l_returnflag", "lineitem", lambda li, a=_agg: QuerySpec(li, "l_returnflag", a, "l_quantity").result().select("g", F.round("res", 6).alias("res")))
put("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS n FROM lineitem GROUP BY l_returnflag", "lineitem", lambda li: li.groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("n")))
put("agg_approx_in_bounds", "SELECT l_returnflag, TRUE AS near FROM lineitem GROUP BY l_returnflag", "lineitem", lambda li: li.groupBy("l_returnflag").agg((F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.count_distinct("l_partkey") - 1) < 0.1).alias("near")))
put("after_delete_agg", "SELECT l_returnflag, count(*) FILTER (WHERE NOT (l_quantity > 40)) AS n FROM lineitem GROUP BY l_returnflag", "lineitem", lambda li: li.groupBy("l_returnflag").agg(F.count(F.when(Predicate.of(l_quantity=Interval(40.000001, 1e9)).complement(), 1)).alias("n")))
STAR = "coalesce(p_type, '*') AS t, coalesce(p_brand, '*') AS b"
put("cube_units", f"SELECT {STAR}, count(*) AS n FROM part GROUP BY CUBE (p_type, p_brand)", "part", lambda p: p.cube("p_type", "p_brand").agg(n()).select(F.coalesce("p_type", F.lit("*")).alias("t"), F.coalesce("p_brand", F.lit("*")).alias("b"), "n"))
put("rollup_units", f"SELECT {STAR}, count(*) AS n FROM part GROUP BY ROLLUP (p_type, p_brand)", "part", lambda p: p.rollup("p_type", "p_brand").agg(n()).select(F.coalesce("p_type", F.lit("*")).alias("t"), F.coalesce("p_brand", F.lit("*")).alias("b"), "n"))
put("gsets_pairs", f"SELECT {STAR}, coalesce(p_size, -1) AS z, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_type, p_brand), (p_type, p_size), (p_brand, p_size))", "part", lambda p: p.groupingSets([["p_type", "p_brand"], ["p_type", "p_size"], ["p_brand", "p_size"]], "p_type", "p_brand", "p_size").agg(n()).select(F.coalesce("p_type", F.lit("*")).alias("t"), F.coalesce("p_brand", F.lit("*")).alias("b"), F.coalesce("p_size", F.lit(-1)).alias("z"), "n"))


@query("unpivot_units", f"SELECT 'b1' AS attr, b1 AS bin, count(*) AS n FROM ({W.synth_sql(2, 'E')}) t GROUP BY b1 UNION ALL SELECT 'b2', b2, count(*) FROM ({W.synth_sql(2, 'E')}) t GROUP BY b2")
def unpivot(spark, sf):
    return W.run(spark, sf, W.synth_sql(2, "E")).unpivot([], ["b1", "b2"], "attr", "bin").groupBy("attr", "bin").agg(n())


# --- windows, sorting, dates, text ------------------------------------------------------------------------------------
def by_supplier(li: DataFrame) -> DataFrame:
    return li.groupBy("l_suppkey").agg(n())


COUNTS = "(SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey) t"
put("rank_groups", f"SELECT l_suppkey, n, dense_rank() OVER (ORDER BY n DESC) AS dr, rank() OVER (ORDER BY n DESC) AS rk FROM {COUNTS}", "lineitem", lambda li: by_supplier(li).withColumns({"dr": F.dense_rank().over(Window.orderBy(F.desc("n"))), "rk": F.rank().over(Window.orderBy(F.desc("n")))}))
put("quartile_groups", f"SELECT l_suppkey, ntile(4) OVER (ORDER BY n DESC, l_suppkey) AS q FROM {COUNTS}", "lineitem", lambda li: by_supplier(li).select("l_suppkey", F.ntile(4).over(Window.orderBy(F.desc("n"), "l_suppkey")).alias("q")))
put("share_of_groups", f"SELECT l_suppkey, round(cume_dist() OVER (ORDER BY n), 9) AS cd, round(percent_rank() OVER (ORDER BY n), 9) AS pr FROM {COUNTS}", "lineitem", lambda li: by_supplier(li).select("l_suppkey", F.round(F.cume_dist().over(Window.orderBy("n")), 9).alias("cd"), F.round(F.percent_rank().over(Window.orderBy("n")), 9).alias("pr")))
put("lag_group", "SELECT d, n - lag(n) OVER (ORDER BY d) AS change FROM (SELECT CAST(ts AS DATE) AS d, count(*) AS n FROM events GROUP BY CAST(ts AS DATE)) t", "events", lambda e: e.groupBy(F.to_date("ts").alias("d")).agg(n()).select("d", (F.col("n") - F.lag("n").over(Window.orderBy("d"))).alias("change")))
put("sat_1d", "SELECT p_size, CAST(sum(n) OVER (ORDER BY p_size ROWS UNBOUNDED PRECEDING) AS BIGINT) AS run FROM (SELECT p_size, count(*) AS n FROM part GROUP BY p_size) t", "part", lambda p: p.groupBy("p_size").agg(n()).select("p_size", F.sum("n").over(Window.orderBy("p_size").rowsBetween(Window.unboundedPreceding, 0)).alias("run")))
put("range_frame", "SELECT p_size, CAST(sum(n) OVER (ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS BIGINT) AS near FROM (SELECT p_size, count(*) AS n FROM part GROUP BY p_size) t", "part", lambda p: p.groupBy("p_size").agg(n()).select("p_size", F.sum("n").over(Window.orderBy("p_size").rangeBetween(-2, 2)).alias("near")))
put("topk_per_group", "SELECT p_type, p_partkey FROM (SELECT p_type, p_partkey, row_number() OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey) AS k FROM part) t WHERE k <= 3", "part", lambda p: p.withColumn("k", F.row_number().over(Window.partitionBy("p_type").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("k <= 3").select("p_type", "p_partkey"))
put("topk_rows", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25", "orders", lambda o: o.select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25))
put("cost_share", """WITH c AS (SELECT o_custkey, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cost FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY o_custkey),
    r AS (SELECT cost, row_number() OVER (ORDER BY cost DESC, o_custkey) AS k, count(*) OVER () AS n FROM c)
    SELECT round(CAST(sum(CASE WHEN k * 100 <= 15 * n THEN cost ELSE 0 END) AS DOUBLE) / CAST(sum(cost) AS DOUBLE), 6) AS share FROM r""", "orders customer", lambda o, c: o.join(c, F.col("o_custkey") == F.col("c_custkey"), "left_semi").groupBy("o_custkey").agg(F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("cost")).withColumns({"k": F.row_number().over(Window.orderBy(F.desc("cost"), "o_custkey")), "n": F.count("*").over(Window.partitionBy())}).agg(F.round(F.sum(F.when(F.col("k") * 100 <= 15 * F.col("n"), F.col("cost")).otherwise(0)).cast("double") / F.sum("cost").cast("double"), 6).alias("share")))
put("by_day", "SELECT CAST(ts AS DATE) AS d, event_type, count(*) AS n FROM events GROUP BY CAST(ts AS DATE), event_type", "events", lambda e: e.groupBy(F.to_date("ts").alias("d"), "event_type").agg(n()))
put("by_hour", "SELECT CAST(extract(hour FROM ts) AS INT) AS h, count(*) AS n FROM events GROUP BY 1", "events", lambda e: e.groupBy(F.hour(F.col("ts").cast("timestamp")).alias("h")).agg(n()))
put("events_k", "SELECT CAST(json_extract(props, '$.k') AS BIGINT) // 10 AS k10, count(*) AS n FROM events GROUP BY 1", "events", lambda e: e.groupBy(F.floor(F.get_json_object("props", "$.k").cast("long") / 10).alias("k10")).agg(n()))
put("page_host_len", "SELECT split_part(url, '/', 3) AS host, count(*) AS n, round(avg(length(html)), 6) AS len FROM pages WHERE url IS NOT NULL GROUP BY 1", "pages", lambda p: p.where("url IS NOT NULL").groupBy(F.split_part("url", F.lit("/"), F.lit(3)).alias("host")).agg(n(), F.round(F.avg(F.length("html")), 6).alias("len")))
put("sample_modhash", "SELECT count(*) AS n FROM lineitem WHERE (l_orderkey * 2654435761 + l_partkey * 40503) % 1000 < 100", "lineitem", lambda li: li.where((F.col("l_orderkey") * 2654435761 + F.col("l_partkey") * 40503) % 1000 < 100).agg(n()))


@query("unit_bins", "SELECT b AS u_p_retailprice, count(*) AS n FROM (" + "SELECT " + " + ".join(f"CAST(p_retailprice >= lo + (hi - lo) * {k} / 15 AS INT)" for k in range(1, 15)) + " AS b FROM (SELECT p_retailprice, min(p_retailprice) OVER () AS lo, max(p_retailprice) OVER () AS hi FROM part) t) x GROUP BY b")
def unit_bins(spark, sf):
    part = table(spark, sf, "part")
    return with_units(part, profile(part, ["p_retailprice"])).groupBy("u_p_retailprice").agg(n())


# --- streams and their batch twins ------------------------------------------------------------------------------------
put("tumbling", "SELECT CAST(epoch(ts) AS BIGINT) // 43200 AS w, count(*) AS n FROM events GROUP BY 1", "events", lambda e: e.groupBy(states.window_of(F.col("ts").cast("timestamp"), "12 hours").alias("w")).agg(n()).select(states.number_of("w", 43200).alias("w"), "n"))
put("sliding", "SELECT w, count(*) AS n FROM (SELECT CAST(epoch(ts) AS BIGINT) // 21600 AS w FROM events UNION ALL SELECT CAST(epoch(ts) AS BIGINT) // 21600 - 1 FROM events) t GROUP BY w", "events", lambda e: e.groupBy(states.window_of(F.col("ts").cast("timestamp"), "12 hours", "6 hours").alias("w")).agg(n()).select(states.number_of("w", 21600).alias("w"), "n"))
put("session_gap", "SELECT user_id, count(*) AS sessions FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events) t WHERE p IS NULL OR ts >= p + INTERVAL 6 HOUR GROUP BY user_id", "events", lambda e: e.groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "6 hours")).agg(n()).groupBy("user_id").agg(F.count("*").alias("sessions")))


@query("stream_states", "SELECT @epoch(ts)@ ~/ 43200 AS w, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS s FROM @events@ GROUP BY @epoch(ts)@ ~/ 43200")
def stream_states(spark, sf):
    from .streaming.states import replay

    return replay(spark, sf)


@query("stream_sliding", "SELECT w, count(*) AS n FROM (SELECT CAST(epoch(ts) AS BIGINT) // 21600 AS w FROM events UNION ALL SELECT CAST(epoch(ts) AS BIGINT) // 21600 - 1 FROM events) t GROUP BY w")
def stream_sliding(spark, sf):
    from .streaming.states import replay

    return replay(spark, sf, 12, 6).select("w", "n")


@query("stream_labels")
def stream_labels(spark, sf):
    from .streaming.states import replay_labels

    return replay_labels(spark, sf)


@query("stream_closed", """WITH t AS (SELECT event_type, @epoch(ts)@ ~/ 43200 AS w, ts, value FROM @events@)
    SELECT event_type, w, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS s FROM t GROUP BY event_type, w
    HAVING (w + 1) * 43200 <= (SELECT epoch(max(ts)) - 3600 FROM t)""")
def stream_closed(spark, sf):
    return stream_labels(spark, sf).drop("label")


# --- formats ----------------------------------------------------------------------------------------------------------
for _form in formats.FORMATS:

    @query(f"format_{_form}", "SELECT p_partkey, p_type, p_size, p_retailprice FROM part")
    def round_trip(spark, sf, form=_form):
        """Written, partitioned by an attribute, and read again."""
        from .streaming.states import folder

        df = table(spark, sf, "part").select("p_partkey", "p_type", "p_size", "p_retailprice")
        path = f"{folder(spark)}/{form}-{uuid.uuid4().hex}"
        formats.save(df, path, form, by=("p_type",))
        return formats.load(spark, path, form, df.schema).select(*df.columns)
