"""Queries, labels, and predicates with their box algebra."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Interval:
    """Values from lo up to hi; hi itself counts if closed."""

    lo: float
    hi: float
    closed: bool = True

    def within(self, o: Interval) -> bool:
        return o.lo <= self.lo and (self.hi < o.hi or (self.hi == o.hi and (o.closed or not self.closed)))

    def merge(self, o: Interval) -> Interval:
        hi = max(self.hi, o.hi)
        return Interval(min(self.lo, o.lo), hi, any(x.closed for x in (self, o) if x.hi == hi))

    def meet(self, o: Interval) -> Interval | None:
        lo, hi = max(self.lo, o.lo), min(self.hi, o.hi)
        closed = all(x.closed for x in (self, o) if x.hi == hi)
        return Interval(lo, hi, closed) if lo < hi or (lo == hi and closed) else None

    def touches(self, o: Interval, step: float = 0.0) -> bool:
        return self.lo <= o.hi + step and o.lo <= self.hi + step

    def sql(self, a: str) -> str:
        return f"({a} >= {self.lo!r} AND {a} {'<=' if self.closed else '<'} {self.hi!r})"


@dataclass(frozen=True)
class Values:
    """A set of discrete values."""

    items: frozenset

    def within(self, o: Values) -> bool:
        return self.items <= o.items

    def merge(self, o: Values) -> Values:
        return Values(self.items | o.items)

    def meet(self, o: Values) -> Values | None:
        both = self.items & o.items
        return Values(both) if both else None

    def touches(self, o: Values, step: float = 0.0) -> bool:
        return True

    def without(self, o: Values) -> Values | None:
        left = self.items - o.items
        return Values(left) if left else None

    def sql(self, a: str) -> str:
        text = ", ".join("'" + x.replace("'", "''") + "'" if isinstance(x, str) else str(x) for x in sorted(self.items, key=str))
        return f"({a} IN ({text}))"


@dataclass(frozen=True)
class Predicate:
    """A conjunction of clauses, one for an attribute at most."""

    clauses: tuple[tuple[str, Interval | Values], ...] = ()

    @staticmethod
    def of(**clauses: Interval | Values) -> Predicate:
        return Predicate(tuple(sorted(clauses.items())))

    @property
    def by(self) -> dict[str, Interval | Values]:
        return dict(self.clauses)

    def merge(self, o: Predicate) -> Predicate:
        """Bounding box and union of values; an attribute that one side leaves open stays open."""
        a, b = self.by, o.by
        return Predicate.of(**{k: a[k].merge(b[k]) for k in a.keys() & b.keys()})

    def intersect(self, o: Predicate) -> Predicate | None:
        out = self.by
        for k, c in o.clauses:
            out[k] = out[k].meet(c) if k in out else c
            if out[k] is None:
                return None
        return Predicate.of(**out)

    def minus(self, o: Predicate, domain: dict[str, Interval | Values] | None = None) -> list[Predicate]:
        """Disjoint predicates that cover what o leaves of this one. An attribute that this one leaves open is cut
        within its domain, given as a clause."""
        if self.intersect(o) is None:
            return [self]
        rest, out = self, []
        for k, c in o.clauses:
            own = rest.by.get(k) or (domain or {}).get(k)
            if own is None:
                raise ValueError(f"{k} needs a clause to be cut")
            pieces = []
            if not isinstance(c, Interval):
                left = own.without(c)
                pieces = [left] if left else []
            else:
                if own.lo < c.lo:
                    pieces.append(Interval(own.lo, c.lo, False))
                if c.hi < own.hi or (c.hi == own.hi and own.closed and not c.closed):
                    pieces.append(Interval(c.hi, own.hi, own.closed))
            for p in pieces:
                out.append(Predicate.of(**{**rest.by, k: p}))
            rest = Predicate.of(**{**rest.by, k: own.meet(c)})
        return out

    def contains(self, o: Predicate) -> bool:
        """Is every row that matches o sure to match this one, by the clauses alone?"""
        b = o.by
        return all(k in b and b[k].within(c) for k, c in self.clauses)

    def adjacent(self, o: Predicate, steps: dict[str, float] | None = None, strict: bool = False) -> bool:
        a, b = self.by, o.by
        if a.keys() != b.keys():
            return False
        if strict and sum(a[k] != b[k] for k in a) != 1:
            return False
        return all(a[k].touches(b[k], (steps or {}).get(k, 0.0)) for k in a)

    def volume(self, domain: dict[str, tuple[float, float] | int], bins: int = 15) -> float:
        """Product of the relative widths; a width of zero counts as one unit."""
        out = 1.0
        for k, c in self.clauses:
            if isinstance(c, Values):
                out *= len(c.items) / domain[k]
            else:
                lo, hi = domain[k]
                out *= max((c.hi - c.lo) / (hi - lo), 1 / bins) if hi > lo else 1.0
        return out

    def to_sql(self) -> str:
        return " AND ".join(c.sql(k) for k, c in self.clauses) or "TRUE"

    def to_column(self) -> Column:
        return F.expr(f"coalesce({self.to_sql()}, FALSE)")

    def complement(self) -> Column:
        """The rows that deletion keeps: a clause on NULL is false, so those rows stay."""
        return ~self.to_column()


@dataclass(frozen=True)
class QuerySpec:
    """One aggregate by group over one relation."""

    source: DataFrame
    group_by: str
    agg: object
    value: str
    dims: tuple[str, ...] = ()
    where: str | None = None
    ignore: tuple[str, ...] = ()

    def rows(self) -> DataFrame:
        df = self.source.where(self.where) if self.where else self.source
        return df.where(F.col(self.value).isNotNull())

    def dimensions(self) -> tuple[str, ...]:
        return tuple(c for c in (self.dims or self.source.columns) if c not in {self.group_by, self.value, *self.ignore})

    def result(self) -> DataFrame:
        if fn := getattr(self.agg, "fn", None):  # a black box
            kind, rows = self.source.schema[self.group_by].dataType.simpleString(), self.rows().select(F.col(self.group_by).alias("g"), F.col(self.value).alias("val"))
            return rows.groupBy("g").applyInPandas(lambda p: p.iloc[:1][["g"]].assign(res=float(fn(p["val"].to_numpy(float)))), f"g {kind}, res double")
        by = self.rows().groupBy(F.col(self.group_by).alias("g"))
        if self.agg.removable:
            return by.agg(self.agg.result(F.col(self.value)).alias("res"))
        return by.agg(*self.agg.state(self.value)).select("g", self.agg.recover().alias("res"))


@dataclass
class Labels:
    """Keys of outliers with their direction (+1 too high, -1 too low), and of hold-outs. Outliers given as a list are
    too high."""

    outliers: dict = field(default_factory=dict)
    holdouts: list = field(default_factory=list)

    def __post_init__(self):
        if not isinstance(self.outliers, dict):
            self.outliers = dict.fromkeys(self.outliers, 1.0)

    def frame(self, spec: QuerySpec) -> DataFrame:
        kind = spec.source.schema[spec.group_by].dataType.simpleString()
        if spec.agg.width > 1:
            rows = [(k, "outlier", self._unit(v, spec.agg.width)) for k, v in self.outliers.items()] + [(k, "holdout", None) for k in self.holdouts]
            return spec.source.sparkSession.createDataFrame(rows, f"g {kind}, label string, v array<double>")
        rows = [(k, "outlier", float(v)) for k, v in self.outliers.items()] + [(k, "holdout", 1.0) for k in self.holdouts]
        return spec.source.sparkSession.createDataFrame(rows, f"g {kind}, label string, v double")

    @staticmethod
    def _unit(v, width: int) -> list[float]:
        """An error vector of length 1; a single number stands for the same sign in every member."""
        own = [float(x) for x in v] if isinstance(v, (list, tuple)) else [float(v)] * width
        size = sum(x * x for x in own) ** 0.5
        if len(own) != width or not size:
            raise ValueError(f"an error vector needs {width} numbers, not all zero")
        return [x / size for x in own]

    def own(self, spec: QuerySpec) -> DataFrame:
        """The rows of the labelled results. A filter by few keys goes below the joins and exchanges of the relation."""
        rows, keys = spec.rows(), [*self.outliers, *self.holdouts]
        if len(keys) > MOST_LISTED or None in keys:
            return rows.join(F.broadcast(self.frame(spec).select(F.col("g").alias("_label"))), F.col(spec.group_by) == F.col("_label"), "left_semi")
        return rows.where(F.col(spec.group_by).isin(keys))

    def without_empty_holdouts(self, spec: QuerySpec) -> Labels:
        """Hold-outs that have no result leave; an outlier without one still fails validation."""
        kept = {r.g for r in self.own(spec).select(F.col(spec.group_by).alias("g")).distinct().collect()}  # labelled keys at most
        return Labels(self.outliers, [k for k in self.holdouts if k in kept])

    def validate(self, spec: QuerySpec, rows: DataFrame | None = None) -> None:
        """rows: the labelled groups' rows (input_groups), if they are there already."""
        if set(self.outliers) & set(self.holdouts):
            raise ValueError("a result is labelled both outlier and hold-out")
        if not self.outliers:
            raise ValueError("no outlier is labelled")
        if spec.group_by == spec.value:
            raise ValueError("the group and the aggregate share an attribute")
        if rows is None:
            rows = spec.rows().select(F.col(spec.group_by).alias("g")).join(F.broadcast(self.frame(spec)), "g", "left_semi")
        keys = rows.select("g").distinct()
        lost = self.frame(spec).join(keys, "g", "left_anti").limit(5).collect()
        if lost:
            raise ValueError(f"labelled keys without a result: {[r.g for r in lost]}")


MOST_LISTED = 1000  # labels up to which a filter lists them
MOST_LABELS = 10_000  # labelled results that the driver holds


def _keys(rows: DataFrame) -> list:
    got = rows.limit(MOST_LABELS + 1).collect()
    if len(got) > MOST_LABELS:
        raise ValueError(f"the rule labels over {MOST_LABELS} results: narrow it")
    return got


def label_by_threshold(result: DataFrame, hi: float, lo: float | None = None) -> Labels:
    """Results above hi are outliers; the rest (those up to lo) hold-outs."""
    out, normal = result.where(F.col("res") > hi).select("g"), result.where(F.col("res") <= (hi if lo is None else lo)).select("g")
    return Labels({r.g: 1.0 for r in _keys(out)}, [r.g for r in _keys(normal)])


def label_top_k(result: DataFrame, k: int, holdout_k: int) -> Labels:
    top = result.orderBy(F.desc("res"), "g").limit(k).collect()
    low = result.orderBy("res", "g").limit(holdout_k).collect()
    return Labels({r.g: 1.0 for r in top}, [r.g for r in low if r.g not in {x.g for x in top}])


def label_zscore(result: DataFrame, z: float = 2.0) -> Labels:
    stats = result.agg(F.avg("res").alias("m"), F.stddev("res").alias("d"))
    rows = result.crossJoin(F.broadcast(stats)).select("g", ((F.col("res") - F.col("m")) / F.col("d")).alias("z"))  # stats is one row
    return Labels({r.g: 1.0 if r.z > 0 else -1.0 for r in _keys(rows.where(F.abs("z") > z))}, [r.g for r in _keys(rows.where(F.abs("z") <= min(1.0, z)))])


def spread(df: DataFrame) -> DataFrame:
    """The rows dealt to all cores, where a scan of few row groups would leave most of them idle. Larger tables, which
    have splits enough, stay as they are."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if 2 * df.rdd.getNumPartitions() <= cores else df


def input_groups(spec: QuerySpec, labels: Labels) -> DataFrame:
    """The rows of the labelled results, tagged, pruned to group, value and dimensions. Labels are a few hundred rows.
    For aggregates that may be centred, val is the value less the mean of its group."""
    rows = labels.own(spec).select(F.col(spec.group_by).alias("g"), F.col(spec.value).alias("val"), *spec.dimensions())
    rows = rows.join(F.broadcast(labels.frame(spec)), "g")
    if not spec.agg.centred:
        return rows
    means = rows.groupBy("g").agg(F.avg("val").alias("_mean"))  # one row for each label
    return rows.join(F.broadcast(means), "g").withColumn("val", F.col("val") - F.col("_mean")).drop("_mean")
