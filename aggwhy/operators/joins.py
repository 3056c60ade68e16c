"""Joins of predicates, cells, windows and groups."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

MOST_BOXES = 100_000  # boxes that are broadcast; beyond it, bin_join


def range_join(cells: DataFrame, boxes: DataFrame, dims: list[str]) -> DataFrame:
    """Cells with the boxes that hold them: boxes have lo_<dim>, hi_<dim>, inclusive; NULL ends are open. The boxes are
    few (checked) and broadcast."""
    if boxes.limit(MOST_BOXES + 1).count() > MOST_BOXES:
        raise ValueError(f"over {MOST_BOXES} boxes: use bin_join")
    on = F.lit(True)
    for a in dims:
        on = on & (F.col(f"lo_{a}").isNull() | ((F.col(a) >= F.col(f"lo_{a}")) & (F.col(a) <= F.col(f"hi_{a}"))))
    return cells.join(F.broadcast(boxes), on)


def bin_join(cells: DataFrame, boxes: DataFrame, dims: list[str]) -> DataFrame:
    """The same for boxes of whole units, as an equality join: a box becomes the units of its first attribute. Every box
    needs ends there; boxes of any number are spread like the cells."""
    first, rest = dims[0], dims[1:]
    units = boxes.withColumn(first, F.explode(F.sequence(f"lo_{first}", f"hi_{first}")))
    out = cells.join(units, first)
    for a in rest:
        out = out.where(F.col(f"lo_{a}").isNull() | F.col(a).between(F.col(f"lo_{a}"), F.col(f"hi_{a}")))
    return out


def interval_join(events: DataFrame, at: str, windows: DataFrame, start: str, end: str, width_s: int) -> DataFrame:
    """Events inside [start, end) of windows that last width_s seconds or less: both sides meet in buckets of that
    length, a window in two at most, so no side is broadcast."""
    bucket = lambda c: F.floor(F.unix_seconds(c) / width_s)
    w = windows.withColumn("_b", F.explode(F.array_distinct(F.array(bucket(F.col(start)), bucket(F.col(end))))))
    e = events.withColumn("_b", bucket(F.col(at)))
    return e.join(w, "_b").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_b")


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Each left row with the last right value of its key before it, by one sort of both sides; key, at and the left
    rows' other columns are kept."""
    others = [c for c in left.columns if c not in {key, at}]
    one = left.select(key, at, F.struct(*others).alias("_l"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(0).alias("_side"))
    two = right.select(key, at, F.lit(None).cast(one.schema["_l"].dataType).alias("_l"), F.col(value).alias("_v"), F.lit(1).alias("_side"))
    w = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, -1)
    both = one.unionByName(two).withColumn(value, F.last("_v", ignorenulls=True).over(w))
    return both.where("_side = 0").select(key, at, *(F.col("_l")[c].alias(c) for c in others), value)
