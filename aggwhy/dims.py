"""Choosing dimensions before a search."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def mutual_information(df: DataFrame, a: str, b: str) -> DataFrame:
    """One row: mi, in nats, of two discrete or binned columns. One pass over the rows, the rest over pairs of values."""
    joint = df.groupBy(F.col(a).alias("a"), F.col(b).alias("b")).agg(F.count("*").cast("double").alias("k"))
    one, two = joint.groupBy("a").agg(F.sum("k").alias("ka")), joint.groupBy("b").agg(F.sum("k").alias("kb"))
    total = joint.agg(F.sum("k").alias("n"))
    rows = joint.join(one, "a").join(two, "b").crossJoin(F.broadcast(total))  # total is one row
    return rows.agg(F.sum(F.col("k") / F.col("n") * F.log(F.col("k") * F.col("n") / (F.col("ka") * F.col("kb")))).alias("mi"))


def rank_dims(df: DataFrame, dims: list[str], target: str, method: str = "corr") -> DataFrame:
    """(dim, score), best first: absolute correlation with the target, or mutual information with it."""
    if method == "corr":
        row = df.agg(*(F.abs(F.corr(F.col(a).cast("double"), F.col(target).cast("double"))).alias(a) for a in dims))
        return row.unpivot([], dims, "dim", "score").orderBy(F.desc("score"), "dim")
    if method == "mi":
        out = None
        for a in dims:
            one = mutual_information(df, a, target).select(F.lit(a).alias("dim"), F.col("mi").alias("score"))
            out = one if out is None else out.unionByName(one)
        return out.orderBy(F.desc("score"), "dim")
    raise ValueError(method)


def drop_redundant(df: DataFrame, dims: list[str], limit: float = 0.95) -> list[str]:
    """Numeric dims without those that correlate over limit with an earlier one."""
    pairs = [(a, b) for i, a in enumerate(dims) for b in dims[i + 1 :]]
    if not pairs:
        return dims
    row = df.agg(*(F.abs(F.corr(F.col(a).cast("double"), F.col(b).cast("double"))).alias(f"{i}") for i, (a, b) in enumerate(pairs))).first()
    gone: set[str] = set()
    for i, (a, b) in enumerate(pairs):
        if a not in gone and (row[i] or 0) > limit:
            gone.add(b)
    return [a for a in dims if a not in gone]
