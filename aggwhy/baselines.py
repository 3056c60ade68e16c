"""What the searches are compared with."""

from __future__ import annotations

import itertools

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .attrs import Attribute
from .lattice import dense_subspaces  # noqa: F401  (the classic search; here with the other baselines)
from .tree import Trees, coded, grow


def topk_box(df: DataFrame, dims: list[str], k: int) -> DataFrame:
    """The bounding box of the k most extreme rows of the outliers."""
    top = df.where("label = 'outlier'").orderBy(F.desc("val"), *dims, "g").limit(k)
    return top.agg(*(x for i, a in enumerate(dims, 1) for x in (F.min(a).alias(f"lo{i}"), F.max(a).alias(f"hi{i}"))))


def plain_provenance(df: DataFrame, truth: str) -> DataFrame:
    """All rows of each outlier, and how many of them are in the truth."""
    return df.where("label = 'outlier'").groupBy("g").agg(F.count("*").alias("n_rows"), F.count(F.when(F.col(truth), 1)).alias("n_true"))


def rank_rows(df: DataFrame, k: int) -> DataFrame:
    return df.where("label = 'outlier'").orderBy(F.desc("val"), "g").limit(k)


def dense_units(df: DataFrame, dims: list[str], min_count: int) -> DataFrame:
    """Units of all dims that hold min_count rows or more: one level of dense_subspaces."""
    return df.groupBy(*dims).agg(F.count("*").alias("n")).where(F.col("n") >= min_count)


def regression_tree(df: DataFrame, target: str, domain: dict[str, Attribute], **options) -> Trees:
    """A plain tree on the values, without groups: its leaves partition the rows."""
    rows = df.select(F.lit(0).alias("g"), F.lit("outlier").alias("label"), F.col(target).alias("val"), F.col(target).cast("double").alias("inf"), *domain)
    return grow(coded(rows, domain), domain, sync="union", **options)[0]


def subset_enum(values: list[float], result, c: float = 1.0) -> tuple[float, tuple[int, ...]]:
    """Every subset of a few rows: the influence of the best one. result: the aggregate over an array."""
    if len(values) > 12:
        raise ValueError("12 rows at most")
    v, best = np.array(values, float), (-np.inf, ())
    for k in range(1, len(v)):
        for s in itertools.combinations(range(len(v)), k):
            got = (result(v) - result(np.delete(v, s))) / k**c
            if got > best[0]:
                best = (got, s)
    return best
