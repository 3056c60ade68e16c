"""Scoring predicates: the influence formula and the ways to get each group's state after deletion.

All ways give the same numbers. `recompute` runs the aggregate again on the rows that stay; `removable` reads the
matching rows only; `conditional` does so for a batch of predicates in one scan; `Cells` aggregates rows to unit cells
once and scores any number of unit-aligned predicates without reading rows again.
"""

from __future__ import annotations

import bisect
import itertools

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .aggregates import Aggregate, BlackBox
from .marks import marked
from .model import Interval, Predicate, Values

BATCH = 100  # predicates of one scan: keeps generated methods small
MOST_BINS = 4096  # bins of one range in a search for medians
MOST_COUNTS = 40_000  # bins of one step of it, each with a count for each predicate of a scan
MOST_CELLS = 2_000_000  # cells that the driver holds; beyond it, score by scans
MOST_GRID = 8_000_000  # entries of one table of prefix sums; beyond it, predicates are scored from the cells by masks


def directed(before: Column, after: Column, v: Column, width: int = 1) -> Column:
    """Change of a result along its error vector. A hold-out of a vector aggregate has none: its change counts by its
    length, as a single number's does by its absolute value."""
    if width == 1:
        return (before - after) * v
    change = F.zip_with(before, after, lambda a, b: a - b)
    add = lambda a, b: a + b
    length = F.sqrt(F.aggregate(F.transform(change, lambda x: x * x), F.lit(0.0), add))
    return F.when(v.isNull(), length).otherwise(F.aggregate(F.zip_with(change, v, lambda a, b: a * b), F.lit(0.0), add))


def influence_column(before: Column, after: Column, v: Column, n: Column, c: float, width: int = 1) -> Column:
    """Directed change of a result for each removed row, discounted by c; 0 if nothing was removed."""
    return F.when(n == 0, F.lit(0.0)).otherwise(directed(before, after, v, width) / F.pow(n.cast("double"), F.lit(float(c))))


def combined(per_group: DataFrame, lam: float, n_out: int, on_empty: str = "invalid") -> DataFrame:
    """(pred_id, outlier_inf, holdout_pen, influence, n) from (pred_id, label, inf, n): the mean over all outliers, also
    those without a matching row, against the largest absolute change of a hold-out. A result that deletion leaves
    undefined (a group deleted whole) makes the predicate 'invalid' (its influence is NULL), counts as 'zero' change, or is
    left out of the mean ('skip')."""
    if on_empty not in {"invalid", "zero", "skip"}:
        raise ValueError(on_empty)
    lost = F.sum((F.col("inf").isNull() & (F.col("label") == "outlier")).cast("int"))
    count = F.lit(n_out) - lost if on_empty == "skip" else F.lit(n_out)
    out = per_group.groupBy("pred_id").agg(
        (F.sum(F.when(F.col("label") == "outlier", F.col("inf"))) / F.nullif(count, F.lit(0))).alias("outlier_inf"),
        F.coalesce(F.max(F.when(F.col("label") == "holdout", F.abs("inf"))), F.lit(0.0)).alias("holdout_pen"),
        F.sum("n").alias("n"),
        F.sum(F.col("inf").isNull().cast("int")).alias("bad"),
    )
    score = lam * F.coalesce("outlier_inf", F.lit(0.0)) - (1 - lam) * F.col("holdout_pen")
    if on_empty == "invalid":
        score = F.when(F.col("bad") == 0, score)
    return out.select("pred_id", "outlier_inf", "holdout_pen", score.alias("influence"), "n")


def n_outliers(df: DataFrame) -> int:
    return df.where("label = 'outlier'").select("g").distinct().count()


def group_states(df: DataFrame, agg: Aggregate) -> DataFrame:
    """The full state and result of each labelled group: tens to hundreds of rows."""
    return df.groupBy("g", "label", "v").agg(*agg.state("val", prefix="f_"), F.count("*").alias("rows")).withColumn("before", agg.recover("f_"))


def conditional(df: DataFrame, agg: Aggregate, preds: list[Predicate], c: float = 1.0, lam: float = 0.5, n_out: int | None = None, on_empty: str = "invalid") -> DataFrame:
    """Scores of predicates by conditional aggregates, BATCH of them in a scan. n_out: the number of outliers, if known."""
    out = None
    for at in range(0, len(preds), BATCH):
        own = preds[at : at + BATCH]
        tagged, texts = marked(df, own)
        cols = []
        for k, text in enumerate(texts):
            hit = F.expr(f"coalesce({text}, FALSE)")
            cols += agg.state("val", hit, f"p{k}_") if agg.removable else [F.expr(agg.sql.format(v=f"CASE WHEN NOT coalesce({text}, FALSE) THEN val END")).cast("double").alias(f"p{k}_r")]
            cols.append(F.count(F.when(hit, 1)).alias(f"n{k}"))
        wide = tagged.groupBy("g", "label", "v").agg(*agg.state("val", prefix="f_"), *cols)
        before = agg.recover("f_")
        rows = []
        for k in range(len(own)):
            after = agg.formula(agg.removed("f_", f"p{k}_")) if agg.removable else F.col(f"p{k}_r")
            rows.append(F.struct(F.lit(at + k).alias("pred_id"), F.col(f"n{k}").alias("n"), influence_column(before, after, F.col("v"), F.col(f"n{k}"), c, agg.width).alias("inf")))
        part = wide.select("g", "label", F.explode(F.array(*rows)).alias("x")).select("label", "x.*")
        out = part if out is None else out.unionByName(part)
    return combined(out, lam, n_outliers(df) if n_out is None else n_out, on_empty)


def removable(df: DataFrame, agg: Aggregate, preds: list[Predicate], c: float = 1.0, lam: float = 0.5, states: DataFrame | None = None) -> DataFrame:
    """Scores from the matching rows alone: the groups' states come from a cache (group_states, one row for a label), and
    rows that match no predicate leave before anything is aggregated."""
    if not agg.removable:
        raise ValueError(f"{agg.name} must run again over the rows that stay")
    states = group_states(df, agg) if states is None else states
    at = F.array_compact(F.array(*(F.when(p.to_column(), F.lit(k)) for k, p in enumerate(preds))))
    hit = df.withColumn("pred_id", F.explode(at)).groupBy("pred_id", "g").agg(*agg.state("val", prefix="p_"), F.count("*").alias("n"))
    after = agg.formula(agg.removed("f_", "p_"))
    rows = hit.join(F.broadcast(states), "g").select("pred_id", "label", "n", influence_column(F.col("before"), after, F.col("v"), F.col("n"), c, agg.width).alias("inf"))
    out = combined(rows, lam, states.where("label = 'outlier'").count())
    every = df.sparkSession.range(len(preds)).select(F.col("id").cast("int").alias("pred_id")).join(out, "pred_id", "left")
    none = F.col("n").isNull()  # no row matches
    return every.select("pred_id", *(F.when(none, 0.0).otherwise(F.col(x)).alias(x) for x in ("outlier_inf", "holdout_pen", "influence")), F.coalesce("n", F.lit(0)).alias("n"))


def hash_sample(df: DataFrame, rate: float, keys: list[str], seed: int = 7) -> DataFrame:
    """The rows whose keys hash below the rate: the same rows however often, and wherever, it runs."""
    return df.where(F.pmod(F.xxhash64(F.lit(seed), *keys), F.lit(1_000_000)) < int(rate * 1_000_000))


def sampled(sample: DataFrame, full: DataFrame, agg: Aggregate, preds: list[Predicate], rate: float, c: float = 1.0, lam: float = 0.5) -> DataFrame:
    """Estimated scores for a preview: only a sample of the rows is read, and the states of what a predicate removes are
    scaled by 1 / rate. full: the exact states of the groups (group_states, hundreds of rows). For removable aggregates
    only; rate 1 with all rows gives the scores of conditional."""
    if not agg.removable:
        raise ValueError(f"{agg.name} cannot be estimated from a sample of the removed rows")
    base, out = F.broadcast(full.withColumnRenamed("g", "_g")), None
    for at in range(0, len(preds), BATCH):
        own = preds[at : at + BATCH]
        cols = [x for k, p in enumerate(own) for x in (*agg.state("val", p.to_column(), f"p{k}_"), F.count(F.when(p.to_column(), 1)).alias(f"n{k}"))]
        part = sample.groupBy("g").agg(*cols)
        wide = part.join(base, part["g"] == F.col("_g"))  # a group without a sampled row has influence 0
        rows = []
        for k in range(len(own)):
            after = agg.formula({x: F.col(f"f_{x}") - F.col(f"p{k}_{x}").cast("double") / F.lit(rate) for x in agg.parts})
            n = F.col(f"n{k}") / F.lit(rate)
            rows.append(F.struct(F.lit(at + k).alias("pred_id"), n.alias("n"), influence_column(F.col("before"), after, F.col("v"), n, c, agg.width).alias("inf")))
        got = wide.select("label", F.explode(F.array(*rows)).alias("x")).select("label", "x.*")
        out = got if out is None else out.unionByName(got)
    return combined(out, lam, full.where("label = 'outlier'").count())


def recompute(df: DataFrame, agg: Aggregate, preds: list[Predicate], c: float = 1.0, lam: float = 0.5, n_out: int | None = None, on_empty: str = "invalid") -> DataFrame:
    """The plain way, for any aggregate: delete, run the aggregate over every group again."""
    ids = F.explode(F.array(*(F.struct(F.lit(k).alias("pred_id"), p.to_column().alias("hit")) for k, p in enumerate(preds))))
    rows = df.select("g", "label", "v", "val", ids.alias("x")).select("g", "label", "v", "val", "x.*")
    if isinstance(agg, BlackBox):
        fn = agg.fn

        def again(pdf):
            kept = pdf.loc[~pdf["hit"], "val"]
            one = pdf.iloc[:1][["pred_id", "g", "label", "v"]].copy()
            one["n"] = int(pdf["hit"].sum())
            one["before"], one["after"] = float(fn(pdf["val"].to_numpy(float))), float(fn(kept.to_numpy(float))) if len(kept) else float("nan")
            return one

        kind = df.schema["g"].dataType.simpleString()
        per = rows.groupBy("pred_id", "g").applyInPandas(again, f"pred_id int, g {kind}, label string, v double, n long, before double, after double")
        per = per.withColumn("after", F.when(~F.isnan("after"), F.col("after")))
    elif agg.removable:
        kept = agg.state("val", ~F.col("hit"), "k_")
        per = rows.groupBy("pred_id", "g", "label", "v").agg(F.count(F.when(F.col("hit"), 1)).alias("n"), *agg.state("val", prefix="f_"), *kept)
        per = per.withColumns({"before": agg.recover("f_"), "after": agg.recover("k_")})
    else:
        sql = agg.sql
        per = rows.withColumn("kept", F.when(~F.col("hit"), F.col("val"))).groupBy("pred_id", "g", "label", "v").agg(F.count(F.when(F.col("hit"), 1)).alias("n"), F.expr(sql.format(v="val")).cast("double").alias("before"), F.expr(sql.format(v="kept")).cast("double").alias("after"))
    inf = influence_column(F.col("before"), F.col("after"), F.col("v"), F.col("n"), c, agg.width)
    return combined(per.select("pred_id", "label", inf.alias("inf"), "n"), lam, n_outliers(df) if n_out is None else n_out, on_empty)


def medians(df: DataFrame, agg: Aggregate, preds: list[Predicate], c: float = 1.0, lam: float = 0.5, n_out: int | None = None, on_empty: str = "invalid") -> DataFrame:
    """Scores of predicates for a median by counts: the values that stay are counted in bins of each group's range, and the
    bins that hold a middle value are binned again until each holds one value. No buffer grows with the values; exact."""
    rows = df.where("val IS NOT NULL").withColumn("x", F.col("val").cast("double"))
    ends = rows.groupBy("g", "label", "v").agg(F.min("x").alias("lo"), F.max("x").alias("hi")).collect()  # one row for each label
    if not all(np.isfinite([r["lo"], r["hi"]]).all() for r in ends):
        return conditional(df, agg, preds, c, lam, n_out, on_empty)
    groups, K = [r["g"] for r in ends], len(preds)
    rows = rows.select("g", "x", *(F.coalesce(p.to_column(), F.lit(False)).alias(f"h{k}") for k, p in enumerate(preds)))
    cols = [F.count("*").alias("k"), *(F.count(F.when(~F.col(f"h{k}"), 1)).alias(f"k{k}") for k in range(K))]
    kind = df.schema["g"].dataType.simpleString()
    # place in the last step, group, ends; and of each place the (number of predicate, rank, slot) that are searched there
    spans = [(g, 0, r["lo"], r["hi"]) for g, r in zip(groups, ends, strict=True)]
    rows, seek, kept, found = rows.withColumn("bin", F.lit(0)), None, {}, {}
    while spans:
        size = max(16, min(MOST_BINS, MOST_COUNTS // len(spans)))
        at = df.sparkSession.createDataFrame([(*s, k) for k, s in enumerate(spans)], f"g {kind}, bin int, lo double, hi double, span int")
        share = (F.col("x") / 2 - F.col("lo") / 2) / (F.col("hi") / 2 - F.col("lo") / 2)
        step = F.when(F.col("hi") > F.col("lo"), F.least(F.lit(size - 1), F.floor(share * size).cast("int"))).otherwise(0)
        rows = rows.join(F.broadcast(at), ["g", "bin"]).withColumn("bin", F.col("span") * size + step).drop("lo", "hi", "span")
        got = rows.groupBy("g", "bin").agg(F.min("x").alias("lo"), F.max("x").alias("hi"), *cols).toPandas().sort_values("bin")
        bins, low, high = (got[x].to_numpy() for x in ("bin", "lo", "hi"))
        first = np.searchsorted(bins, np.arange(len(spans) + 1) * size)
        runs = np.vstack([np.zeros(K + 1, np.int64), got.iloc[:, 4:].to_numpy(np.int64).cumsum(0)])
        if seek is None:
            kept = {k: runs[first[k + 1]] - runs[first[k]] for k in range(len(spans))}
            seek = [[(j, m, (k, j, i)) for j in range(K + 1) if n[j] for i, m in enumerate(((n[j] - 1) // 2, n[j] // 2))] for k, n in kept.items()]
        new: dict[int, list] = {}
        for k, own in enumerate(seek):
            for j, m, slot in own:  # the first bin after which more than m values that stay have passed
                base = runs[first[k], j]
                b = first[k] + int(np.searchsorted(runs[first[k] + 1 : first[k + 1] + 1, j], base + m, "right"))
                if low[b] == high[b]:
                    found[slot] = low[b]
                else:
                    new.setdefault(b, []).append((j, m - int(runs[b, j] - base), slot))
        spans, seek = [(got["g"].iat[b], int(bins[b]), float(low[b]), float(high[b])) for b in sorted(new)], [new[b] for b in sorted(new)]
        spans = [(g.item() if isinstance(g, np.generic) else g, *rest) for g, *rest in spans]
    middle = lambda k, j: found[k, j, 0] / 2 + found[k, j, 1] / 2 if kept[k][j] else None
    per = [(j - 1, r["label"], r["v"], int(kept[k][0] - kept[k][j]), middle(k, 0), middle(k, j)) for k, r in enumerate(ends) for j in range(1, K + 1)]
    wide = df.sparkSession.createDataFrame([(*x[:4], *(y if y is None else float(y) for y in x[4:])) for x in per], "pred_id int, label string, v double, n long, before double, after double")
    inf = influence_column(F.col("before"), F.col("after"), F.col("v"), F.col("n"), c)
    return combined(wide.select("pred_id", "label", inf.alias("inf"), "n"), lam, n_outliers(df) if n_out is None else n_out, on_empty)


def tuple_influence(df: DataFrame, agg: Aggregate) -> DataFrame:
    """Each row with the directed influence of deleting it alone; group states are broadcast (labelled groups only)."""
    full = group_states(df, agg).select(F.col("g").alias("_g"), *(f"f_{p}" for p in agg.parts), "before")
    one = agg.single("val")
    after = agg.formula({p: F.col(f"f_{p}") - one[p] for p in agg.parts})
    out = df.join(F.broadcast(full), df["g"] == F.col("_g"))
    return out.select(*df.columns, directed(F.col("before"), after, F.col("v"), agg.width).alias("inf"))


def responsible_set(df: DataFrame, agg: Aggregate, order: str = "val", c: float = 1.0) -> DataFrame:
    """The best prefix of each outlier's rows sorted by their own influence: rows with rank and prefix influence."""
    rows = tuple_influence(df.where("label = 'outlier'"), agg)
    full = group_states(df.where("label = 'outlier'"), agg).select(F.col("g").alias("_g"), *(f"f_{p}" for p in agg.parts), "before")
    rows = rows.join(F.broadcast(full), rows["g"] == F.col("_g"))
    w = Window.partitionBy("g").orderBy(F.desc("inf"), *(F.col(x) for x in df.columns if x not in {"g", "label", "v"})).rowsBetween(Window.unboundedPreceding, 0)
    run = {"n": F.count("*").over(w), "s": F.sum("val").over(w), "q": F.sum(F.col("val").cast("double") * F.col("val")).over(w)}
    rows = rows.withColumns({f"r_{p}": run[p] for p in agg.parts} | {"rank": run["n"]})
    after = agg.formula(agg.removed("f_", "r_"))
    return rows.select(*df.columns, "rank", influence_column(F.col("before"), after, F.col("v"), F.col("rank"), c, agg.width).alias("prefix_inf"))


def what_if(rows: DataFrame, group: str, agg: Aggregate, value: str, pred: Predicate) -> DataFrame:
    """(g, before, after) of every result, from one pass."""
    by = rows.groupBy(F.col(group).alias("g"))
    if agg.removable:
        return by.agg(agg.result(F.col(value)).alias("before"), agg.result(F.when(pred.complement(), F.col(value))).alias("after"))
    kept = agg.sql.format(v=f"CASE WHEN NOT coalesce({pred.to_sql()}, FALSE) THEN {value} END")
    return by.agg(F.expr(agg.sql.format(v=value)).cast("double").alias("before"), F.expr(kept).cast("double").alias("after"))


def describe(df: DataFrame, pred: Predicate) -> DataFrame:
    """By label: the rows that a predicate matches, their mean, smallest and largest value, and the groups they touch."""
    hit = df.where(pred.to_column())
    return hit.groupBy("label").agg(F.count("*").alias("n"), F.avg("val").alias("mean"), F.min("val").alias("low"), F.max("val").alias("high"), F.countDistinct("g").alias("groups"))


def accuracy(df: DataFrame, pred: Predicate, truth: str) -> DataFrame:
    """Precision, recall and F of the matched rows of the outlier groups against a truth column."""
    hit, true = pred.to_column(), F.coalesce(F.col(truth), F.lit(False))
    row = df.where("label = 'outlier'").agg(F.count(F.when(hit, 1)).alias("n_matched"), F.count(F.when(true, 1)).alias("n_truth"), F.count(F.when(hit & true, 1)).alias("n_both"))
    p = F.when(F.col("n_matched") > 0, F.col("n_both") / F.col("n_matched")).otherwise(0.0)
    r = F.when(F.col("n_truth") > 0, F.col("n_both") / F.col("n_truth")).otherwise(0.0)
    return row.select("n_matched", "n_truth", p.alias("precision"), r.alias("recall"), F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(0.0).alias("f"))


class Cells:
    """Rows aggregated to unit cells (group x units), with the largest single-row change in each: one shuffle, then
    every unit-aligned predicate is scored from the cells. Dimensions hold unit numbers or discrete values."""

    def __init__(self, df: DataFrame, agg: Aggregate, dims: list[str], lam: float = 0.5):
        if not agg.removable:
            raise ValueError("cells need a removable aggregate")
        self.agg, self.dims, self.lam = agg, dims, lam
        rows = tuple_influence(df, agg)
        table = rows.groupBy("g", "label", "v", *dims).agg(*agg.state("val", prefix="c_"), F.count("*").alias("rows"), F.max("inf").alias("top"))
        got = table.limit(MOST_CELLS + 1).toPandas()
        if len(got) > MOST_CELLS:
            raise ValueError(f"over {MOST_CELLS} cells; use fewer dimensions or the conditional scorer")
        got = got.sort_values(["g", *dims]).reset_index(drop=True)
        self.groups = got[["g", "label", "v"]].drop_duplicates().reset_index(drop=True)
        self.g = self.groups.reset_index().merge(got[["g"]].reset_index(), on="g").sort_values("index_y")["index_x"].to_numpy()
        self.is_out = (self.groups["label"] == "outlier").to_numpy()
        self.v = self.groups["v"].to_numpy(float)
        self.domain, self.code = {}, {}
        for a in dims:
            values = sorted(got[a].dropna().unique().tolist())
            self.domain[a] = values
            self.code[a] = np.searchsorted(np.array(values, dtype=object if isinstance(values[0], str) else None), got[a].to_numpy())
        self.part = {p: got[f"c_{p}"].to_numpy(float) for p in agg.parts}
        self.rows, self.top = got["rows"].to_numpy(float), got["top"].to_numpy(float)
        n = len(self.groups)
        self.full = {p: np.bincount(self.g, x, n) for p, x in self.part.items()}
        self.before = agg.number(self.full)
        self.scored = 0
        self._masks: dict = {}
        self._sums = self._prefix_sums()

    def _prefix_sums(self) -> dict[str, np.ndarray] | None:
        """Sums of every box from the origin, group last; None if the dense grid is too large."""
        shape = (*(len(self.domain[a]) for a in self.dims), len(self.groups))
        if not self.dims or np.prod([x + 1 for x in shape], dtype=float) > MOST_GRID:
            return None
        at = np.ravel_multi_index((*(self.code[a] for a in self.dims), self.g), shape)
        out = {}
        for p, x in {**self.part, "rows": self.rows}.items():
            t = np.bincount(at, x, int(np.prod(shape))).reshape(shape)
            for ax in range(len(self.dims)):
                t = np.cumsum(t, axis=ax)
            out[p] = np.pad(t, [(1, 0)] * len(self.dims) + [(0, 0)]).reshape(-1, shape[-1])
        return out

    def box(self, pred: Predicate) -> tuple[list[int], list[int]] | None:
        """Unit numbers (first, past the last) of each dimension; None for a set of several values."""
        lo, hi = [], []
        by = pred.by
        for a in self.dims:
            d, q = self.domain[a], by.get(a)
            if q is None:
                first, last = 0, len(d)
            elif isinstance(q, Interval):
                first, last = bisect.bisect_left(d, q.lo), (bisect.bisect_right if q.closed else bisect.bisect_left)(d, q.hi)
            elif len(q.items) == 1:
                (x,) = q.items
                first = bisect.bisect_left(d, x)
                last = bisect.bisect_right(d, x)
            else:
                return None
            lo.append(first)
            hi.append(max(first, last))
        return lo, hi

    def box_sums(self, lo: np.ndarray, hi: np.ndarray) -> dict[str, np.ndarray]:
        """The state of each box (rows of lo, hi) and group: signed sums over the corners."""
        size = [len(self.domain[a]) + 1 for a in self.dims]
        out = {p: np.zeros((len(lo), len(self.groups))) for p in self._sums}
        for corner in itertools.product((0, 1), repeat=len(self.dims)):
            at = np.ravel_multi_index([hi[:, k] if up else lo[:, k] for k, up in enumerate(corner)], size)
            sign = 1.0 if (len(self.dims) - sum(corner)) % 2 == 0 else -1.0
            for p, t in self._sums.items():
                out[p] += sign * t[at]
        return out

    def score_boxes(self, lo: np.ndarray, hi: np.ndarray, c: float, holdouts: bool = True) -> np.ndarray:
        """Influences of many boxes of unit numbers at once."""
        self.scored += len(lo)
        out = np.empty(len(lo))
        for at in range(0, len(lo), 8192):
            gone = self.box_sums(lo[at : at + 8192], hi[at : at + 8192])
            n = gone.pop("rows")
            delta = (self.before - self.agg.number({p: self.full[p] - x for p, x in gone.items()})) * self.v
            inf = np.where(n > 0, delta / np.maximum(n, 1) ** c, 0.0)
            pen = np.abs(inf[:, ~self.is_out]).max(1, initial=0.0) if holdouts else 0.0
            one = self.lam * inf[:, self.is_out].sum(1) / self.is_out.sum() - (1 - self.lam) * pen
            out[at : at + 8192] = np.where(np.isnan(inf).any(1), -np.inf, one)
        return out

    def score_many(self, preds: list[Predicate], c: float, holdouts: bool = True) -> np.ndarray:
        boxes = [self.box(p) for p in preds] if self._sums else [None]
        if not preds or any(b is None for b in boxes):
            return np.array([self.score(p, c, holdouts) for p in preds])
        return self.score_boxes(np.array([b[0] for b in boxes]), np.array([b[1] for b in boxes]), c, holdouts)

    def occupied(self, preds: list[Predicate]) -> np.ndarray:
        """Does a predicate match a row?"""
        boxes = [self.box(p) for p in preds] if self._sums else [None]
        if any(b is None for b in boxes):
            return np.array([self.mask(p).any() for p in preds])
        parts = [self.box_sums(np.array([b[0] for b in boxes[k : k + 8192]]), np.array([b[1] for b in boxes[k : k + 8192]]))["rows"].any(1) for k in range(0, len(boxes), 8192)]
        return np.concatenate(parts) if parts else np.zeros(0, bool)

    def mask(self, pred: Predicate) -> np.ndarray:
        out = np.ones(len(self.g), bool)
        for key in pred.clauses:
            if key not in self._masks:
                a, c = key
                if (len(self._masks) + 1) * len(self.g) > 200_000_000:
                    self._masks.clear()
                ok = np.array([(c.lo <= x < c.hi or (c.closed and x == c.hi)) if isinstance(c, Interval) else x in c.items for x in self.domain[a]])
                self._masks[key] = ok[self.code[a]]
            out &= self._masks[key]
        return out

    def per_group(self, pred: Predicate) -> tuple[np.ndarray, np.ndarray]:
        """(directed change, rows removed) of each group."""
        if self._sums and (b := self.box(pred)):
            gone = {p: x[0] for p, x in self.box_sums(np.array([b[0]]), np.array([b[1]])).items()}
            n = gone.pop("rows")
            return (self.before - self.agg.number({p: self.full[p] - gone[p] for p in gone})) * self.v, n
        m = self.mask(pred)
        n = np.bincount(self.g[m], self.rows[m], len(self.groups))
        gone = {p: np.bincount(self.g[m], x[m], len(self.groups)) for p, x in self.part.items()}
        return (self.before - self.agg.number({p: self.full[p] - gone[p] for p in gone})) * self.v, n

    def score(self, pred: Predicate, c: float, holdouts: bool = True) -> float:
        self.scored += 1
        delta, n = self.per_group(pred)
        inf = np.where(n > 0, delta / np.maximum(n, 1) ** c, 0.0)
        if np.isnan(inf).any():
            return -np.inf
        pen = np.abs(inf[~self.is_out]).max(initial=0.0) if holdouts else 0.0
        return float(self.lam * inf[self.is_out].sum() / self.is_out.sum() - (1 - self.lam) * pen)

    def bound(self, pred: Predicate, c: float) -> float:
        """No box inside pred has more influence, for a non-negative additive change and v = +1: of n rows the change
        is at most min(change of pred, n * largest single change), at its worst for the n where both meet."""
        m = self.mask(pred)
        delta, _ = self.per_group(pred)
        top = np.zeros(len(self.groups))
        np.maximum.at(top, self.g[m], self.top[m])
        delta, top = np.maximum(delta, 0), np.maximum(top, 0)
        best = delta ** (1 - c) * top**c if c <= 1 else top
        return float(self.lam * best[self.is_out].sum() / self.is_out.sum())

    def units(self, a: str) -> list[Predicate]:
        return [Predicate.of(**{a: Values(frozenset([x])) if isinstance(x, str) else Interval(x, x)}) for x in self.domain[a]]

    def ranges(self, a: str) -> list[Predicate]:
        d = self.domain[a]
        return [Predicate.of(**{a: Interval(lo, hi)}) for lo, hi in itertools.combinations_with_replacement(d, 2)]
