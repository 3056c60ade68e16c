"""Aggregates with constant-size states that rows can be removed from, and their properties."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class Aggregate:
    """States are columns n, s, q (count, sum, sum of squares). recover takes a prefix for the state's columns, so that
    the same formula serves the full state and the state after removal. centred: a result changes by deletion as it would
    if a constant were taken from all values of its group, so input_groups takes the group's mean and no digits cancel."""

    name = ""
    centred = False
    removable = True
    independent = True
    parts: tuple[str, ...] = ("n", "s")
    width = 1  # over 1: a result is an array of so many numbers

    def state(self, value: str, when: Column | None = None, prefix: str = "") -> list[Column]:
        v = F.col(value)
        made = {"n": F.lit(1), "s": v, "q": v.cast("double") * v}
        return [F.coalesce(F.sum(F.when(when, made[p]) if when is not None else made[p]), F.lit(0)).alias(prefix + p) for p in self.parts]

    def single(self, value: str) -> dict[str, Column]:
        """The state of one row."""
        return {"n": F.lit(1), "s": F.col(value), "q": F.col(value).cast("double") * F.col(value)}

    def removed(self, full: str, part: str) -> dict[str, Column]:
        return {p: F.col(full + p) - F.col(part + p) for p in self.parts}

    def formula(self, x: dict[str, Column]) -> Column:
        raise NotImplementedError

    def recover(self, prefix: str = "") -> Column:
        return self.formula({p: F.col(prefix + p) for p in self.parts})

    def number(self, x: dict[str, np.ndarray]) -> np.ndarray:
        """The same formula over arrays."""
        raise NotImplementedError

    def result(self, value: Column) -> Column:
        """The aggregate itself over a column; NULL values are left out."""
        raise NotImplementedError

    def check(self, df: DataFrame, value: str = "val") -> bool:
        """Does a predicate that contains another have at least its delta, on these rows?"""
        return False


class Count(Aggregate):
    name, parts = "count", ("n",)

    def result(self, value):
        return F.count(value).cast("double")

    def formula(self, x):
        return x["n"].cast("double")

    def number(self, x):
        return x["n"]

    def check(self, df, value="val"):
        return True


class Sum(Aggregate):
    name = "sum"

    def result(self, value):
        return F.coalesce(F.sum(value), F.lit(0)).cast("double")

    def formula(self, x):
        return x["s"].cast("double")

    def number(self, x):
        return x["s"]

    def check(self, df, value="val"):
        low = df.agg(F.min(value)).first()[0]
        return low is None or low >= 0


class Avg(Aggregate):
    name = "avg"

    def result(self, value):
        return F.sum(value).cast("double") / F.count(value)

    def formula(self, x):
        return F.when(x["n"] > 0, x["s"].cast("double") / x["n"])

    def number(self, x):
        with np.errstate(all="ignore"):
            return np.where(x["n"] > 0, x["s"] / x["n"], np.nan)


class Variance(Aggregate):
    """Of values centred on their group (see centred): sums of squares of raw values would cancel. ddof 1 for a sample,
    0 for a population."""

    name, parts, ddof, root, centred = "variance", ("n", "s", "q"), 1, False, True

    def __init__(self, ddof: int = 1):
        self.ddof = ddof

    def result(self, value):
        fn = {(False, 1): F.var_samp, (False, 0): F.var_pop, (True, 1): F.stddev_samp, (True, 0): F.stddev_pop}[self.root, self.ddof]
        return F.when(F.count(value) > self.ddof, fn(value))

    def formula(self, x):
        s = x["s"].cast("double")
        out = F.greatest(F.lit(0.0), x["q"] - s * s / x["n"]) / (x["n"] - self.ddof)
        return F.when(x["n"] > self.ddof, F.sqrt(out) if self.root else out)

    def number(self, x):
        with np.errstate(all="ignore"):
            out = np.maximum(0, x["q"] - x["s"] ** 2 / x["n"]) / (x["n"] - self.ddof)
            return np.where(x["n"] > self.ddof, np.sqrt(out) if self.root else out, np.nan)


class Stddev(Variance):
    name, root = "stddev", True


class Recomputed(Aggregate):
    """Not removable: the aggregate runs again over the rows that stay."""

    removable = independent = False
    parts = ()

    def __init__(self, name: str, sql: str, anti_monotone: bool = False):
        self.name, self.sql, self.anti = name, sql, anti_monotone

    def state(self, value, when=None, prefix=""):
        return [F.expr(self.sql.format(v=value)).cast("double").alias(prefix + "r")]

    def recover(self, prefix=""):
        return F.col(prefix + "r")

    def result(self, value):
        raise ValueError("use state")

    def check(self, df, value="val"):
        return self.anti


def Max() -> Recomputed:
    return Recomputed("max", "max({v})", True)


def Min() -> Recomputed:
    return Recomputed("min", "min({v})")


def Median() -> Recomputed:
    return Recomputed("median", "median({v})")


def Mode() -> Recomputed:
    """The most frequent value, the smallest one among equals."""
    return Recomputed("mode", "mode() WITHIN GROUP (ORDER BY {v})")


class Ratio(Aggregate):
    """sum(value) / sum(weight): composed of sums, so removable."""

    name, parts = "ratio", ("s", "w")

    def __init__(self, weight: str):
        self.weight = weight

    def state(self, value, when=None, prefix=""):
        cols = {"s": F.col(value), "w": F.col(self.weight)}
        return [F.coalesce(F.sum(F.when(when, c) if when is not None else c), F.lit(0)).alias(prefix + p) for p, c in cols.items()]

    def formula(self, x):
        return F.when(x["w"] != 0, x["s"].cast("double") / x["w"])

    def single(self, value):
        return {"s": F.col(value), "w": F.col(self.weight)}

    def result(self, value):
        weight = F.sum(F.when(value.isNotNull(), F.col(self.weight)))
        return F.when(weight != 0, F.sum(value).cast("double") / weight)

    def number(self, x):
        with np.errstate(all="ignore"):
            return np.where(x["w"] != 0, x["s"] / x["w"], np.nan)


class Vector(Aggregate):
    """Several aggregates of one value as one array. Its parts are those of its members, each kept once; an error vector
    has one number for each member. Boxes of it are scored by scans (conditional, recompute, sampled), not from cells."""

    def __init__(self, members: list[Aggregate]):
        if not all(m.removable and {*m.parts} <= {"n", "s", "q"} for m in members):
            raise ValueError("a vector takes counts, sums, averages, variances and deviations of one value")
        self.members, self.width = members, len(members)
        self.name = "[" + ", ".join(m.name for m in members) + "]"
        self.parts = tuple(p for p in ("n", "s", "q") if any(p in m.parts for m in members))
        self.independent = all(m.independent for m in members)
        self.centred = any(m.centred for m in members) and not any(m.name == "sum" for m in members)

    def result(self, value):
        return F.array(*(m.result(value) for m in self.members))

    def formula(self, x):
        return F.array(*(m.formula(x) for m in self.members))


@dataclass
class BlackBox(Aggregate):
    """Any function of the values of a group; each predicate runs it again (grouped Pandas)."""

    fn: Callable = np.mean
    name: str = "black box"
    removable = independent = False
    parts = ()


REGISTRY: dict[str, Callable[..., Aggregate]] = {"count": Count, "sum": Sum, "avg": Avg, "stddev": Stddev, "variance": Variance, "max": Max, "min": Min, "median": Median, "mode": Mode}


def register_aggregate(name: str, make: Callable[..., Aggregate]) -> None:
    """A user's aggregate: state, removed, formula, independent and check as above."""
    REGISTRY[name] = make


def choose_partitioner(agg: Aggregate, df: DataFrame, value: str = "val") -> str:
    """bottomup if the aggregate is independent and its check holds, tree if independent, else exhaustive."""
    if not agg.independent:
        return "exhaustive"
    return "bottomup" if agg.check(df, value) else "tree"
