"""Attributes of a search: their kinds, domains and units.

A continuous attribute is cut into bins of equal width, an ordinal one (whole numbers, few of them) has its own values as
units and takes ranges of them, a discrete one takes sets of values. Kinds are inferred, and given where a number is
really a name (a sensor's id)."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import Interval, Predicate, Values

BINS = 15
FEW = 64  # distinct whole numbers up to which an attribute is ordinal
MOST_VALUES = 20_000  # values of a discrete attribute that searches over units take
KINDS = ("continuous", "ordinal", "discrete")


@dataclass(frozen=True)
class Attribute:
    name: str
    kind: str
    lo: float | None = None
    hi: float | None = None
    values: tuple = ()
    bins: int = BINS

    @property
    def size(self) -> int:
        """Number of units."""
        return (self.bins if self.hi > self.lo else 1) if self.kind == "continuous" else len(self.values)

    @property
    def ranged(self) -> bool:
        return self.kind != "discrete"

    def edges(self) -> list[float]:
        return [self.lo + (self.hi - self.lo) * k / self.bins for k in range(self.bins)] + [self.hi]

    def unit(self) -> Column:
        """The bin of a continuous value, by comparison with the edges that clauses name; else the value itself. NULL and
        NaN have none."""
        x = F.col(f"`{self.name}`")
        if self.kind != "continuous":
            return x
        x = x.cast("double")
        inner = [F.lit(e) for e in self.edges()[1:-1]] if self.size > 1 else []
        bin_ = sum(((x >= e).cast("int") for e in inner), F.lit(0))
        return F.when(x.isNotNull() & ~F.isnan(x), bin_).cast("int")

    def codes(self, units: Sequence) -> np.ndarray:
        """Unit numbers of units as Spark gave them; `size` for NULL."""
        none = np.array([x is None or x != x for x in units])
        out = np.full(len(none), self.size)
        if self.kind == "continuous":
            out[~none] = np.array([x for x, n in zip(units, none, strict=True) if not n], np.int64)
        else:
            place = {v: k for k, v in enumerate(self.values)}
            out[~none] = [place[x] for x, n in zip(units, none, strict=True) if not n]
        return out

    def clause(self, mask: np.ndarray) -> Interval | Values | None:
        """The clause that holds for the units of a mask (a run of them, unless discrete); None if it holds for all."""
        at = np.flatnonzero(mask)
        if len(at) == self.size:
            return None
        if self.kind == "discrete":
            return Values(frozenset(self.values[k] for k in at))
        first, last = int(at[0]), int(at[-1])
        if self.kind == "ordinal":
            return Interval(self.values[first], self.values[last])
        e = self.edges()
        return Interval(e[first], e[last + 1], last == self.size - 1)


def profile(df: DataFrame, dims: Sequence[str], kinds: dict[str, str] | None = None, bins: int = BINS, most: int = MOST_VALUES) -> dict[str, Attribute]:
    """Kind and domain of each attribute: one pass for ends and counts, one for the values of those that need them (`most`
    of an attribute). Attributes without a value are left out."""
    kinds = kinds or {}
    if bad := {k for k in kinds.values() if k not in KINDS}:
        raise ValueError(f"unknown kinds: {sorted(bad)}")
    types = {a: df.schema[a].dataType.typeName() for a in dims}
    if odd := [a for a, t in types.items() if t not in {"string", "boolean", "byte", "short", "integer", "long", "float", "double", "decimal"}]:
        raise ValueError(f"cast these attributes to numbers or texts first: {odd}")
    number = [a for a in dims if types[a] not in {"string", "boolean"}]
    x = {a: F.col(f"`{a}`").cast("double") for a in number}
    got = df.agg(
        *(F.approx_count_distinct(f"`{a}`").alias(f"n{k}") for k, a in enumerate(dims)),
        *(e for a in number for e in (F.min(F.when(~F.isnan(x[a]), x[a])).alias(f"lo_{a}"), F.max(F.when(~F.isnan(x[a]), x[a])).alias(f"hi_{a}"))),
    ).first()
    kind = {}
    for k, a in enumerate(dims):
        whole = types[a] in {"byte", "short", "integer", "long"}
        kind[a] = kinds.get(a) or ("discrete" if a not in number else "ordinal" if whole and got[f"n{k}"] <= FEW else "continuous")
        if kind[a] != "continuous" and got[f"n{k}"] > 1.2 * most:
            raise ValueError(f"{a} has over {most} values: leave it out, or group its values first")
    named = [a for a in dims if kind[a] != "continuous"]
    sets = df.agg(*(F.collect_set(f"`{a}`").alias(f"s{k}") for k, a in enumerate(named))).first() if named else ()
    out = {}
    for a in dims:
        if kind[a] == "continuous":
            if got[f"lo_{a}"] is not None:
                out[a] = Attribute(a, "continuous", got[f"lo_{a}"], got[f"hi_{a}"], (), bins)
        else:
            values = tuple(sorted(v for v in sets[named.index(a)] if v == v))
            if values:
                out[a] = Attribute(a, kind[a], None, None, values, bins)
    return out


def with_units(df: DataFrame, domain: dict[str, Attribute], prefix: str = "u_") -> DataFrame:
    """df with a column of units for each attribute."""
    return df.withColumns({f"{prefix}{a}": x.unit() for a, x in domain.items()})


def predicate(domain: dict[str, Attribute], masks: dict[str, np.ndarray]) -> Predicate:
    own = {a: domain[a].clause(m) for a, m in masks.items()}
    return Predicate.of(**{a: q for a, q in own.items() if q is not None})
