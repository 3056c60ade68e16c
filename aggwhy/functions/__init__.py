"""Functions over predicates as data: clauses as maps, texts as rows, and Python functions for what columns cannot say."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Interval, Predicate

CLAUSES = "map<string, struct<lo: double, hi: double, closed: boolean, items: array<string>>>"


def clause_map(pred: Predicate) -> dict:
    """attribute → ends or values, as a row of the type CLAUSES."""
    out = {}
    for a, q in pred.clauses:
        ranged = isinstance(q, Interval)
        out[a] = (float(q.lo), float(q.hi), q.closed, None) if ranged else (None, None, None, sorted(map(str, q.items)))
    return out


def predicates_frame(spark: SparkSession, preds: list[Predicate]) -> DataFrame:
    """(pred_id, predicate, clauses) with clauses as a map."""
    return spark.createDataFrame([(k, p.to_sql(), clause_map(p)) for k, p in enumerate(preds)], f"pred_id int, predicate string, clauses {CLAUSES}")


def width_of(clauses: Column, attribute: str) -> Column:
    """Width of the range on an attribute; NULL without one."""
    return F.element_at(F.map_filter(clauses, lambda k, v: (k == F.lit(attribute)) & v["lo"].isNotNull()), attribute)["hi"] - F.element_at(clauses, attribute)["lo"]


def black_box_clause(fn):
    """A clause that only Python can decide, over one column in Arrow batches: fn takes a pandas Series, gives booleans."""

    @F.pandas_udf("boolean")
    def clause(x: pd.Series) -> pd.Series:
        return fn(x)

    return clause


def black_box_aggregate(fn):
    """A user's aggregate over the values of a group, in Arrow batches."""

    @F.pandas_udf("double")
    def agg(x: pd.Series) -> float:
        return float(fn(x))

    return agg
