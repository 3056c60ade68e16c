"""SQL entry: the relation is a query, roles are arguments; table functions list clauses and unit ranges."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..aggregates import REGISTRY
from ..explain import explain
from ..model import Labels, QuerySpec


def explain_sql(spark: SparkSession, query: str, group_by: str, agg: str, value: str, outliers: dict, holdouts: list, dims: list[str], c: float = 1.0, method: str = "exhaustive") -> DataFrame:
    spec = QuerySpec(spark.sql(query), group_by, REGISTRY[agg](), value, tuple(dims))
    return explain(spec, Labels(outliers, holdouts), dims, method, c).frame(spark)


def clauses_of(text: str) -> list[str]:
    """The clauses of a predicate's text: parted by AND outside parentheses and quotes, without their own parentheses."""
    out, depth, quoted, start, k = [], 0, False, 0, 0
    while k < len(text):
        x = text[k]
        quoted ^= x == "'"
        depth += 0 if quoted else (x == "(") - (x == ")")
        if not quoted and not depth and text.startswith(" AND ", k):
            out.append(text[start:k])
            start = k = k + 5
            continue
        k += 1
    out.append(text[start:])
    return [x[1:-1] if x.startswith("(") and x.endswith(")") else x for x in out]


@udtf(returnType="clause string")
class ExplainClauses:
    """One row for each clause of a predicate's text."""

    def eval(self, predicate: str):
        for part in clauses_of(predicate or ""):
            yield (part,)


@udtf(returnType="lo int, hi int")
class UnitRanges:
    """Every run of consecutive units of so many bins."""

    def eval(self, bins: int):
        for lo in range(bins or 0):
            for hi in range(lo, bins):
                yield lo, hi


def register(spark: SparkSession) -> None:
    spark.udtf.register("explain_clauses", ExplainClauses)
    spark.udtf.register("unit_ranges", UnitRanges)
