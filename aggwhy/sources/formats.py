"""Relations and explanations in and out of files and catalog tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "csv", "json", "orc")


def load(spark: SparkSession, path: str, form: str = "parquet", schema=None) -> DataFrame:
    """A relation of a folder or file. Text formats need a schema: reading it off the data would cost a pass."""
    if form not in FORMATS:
        raise ValueError(f"{form} is none of {FORMATS}")
    if form in {"csv", "json"} and schema is None:
        raise ValueError(f"{form} needs a schema")
    reader = spark.read.format(form)
    if schema is not None:
        reader = reader.schema(schema)
    return reader.option("header", "true").load(path) if form == "csv" else reader.load(path)


def save(df: DataFrame, path: str, form: str = "parquet", by: tuple[str, ...] = (), mode: str = "errorifexists") -> None:
    """A relation or ranked predicates into a folder, one subfolder for each value of `by` (say, the run)."""
    if form not in FORMATS:
        raise ValueError(f"{form} is none of {FORMATS}")
    writer = df.write.format(form).mode(mode)
    if form == "csv":
        writer = writer.option("header", "true")
    (writer.partitionBy(*by) if by else writer).save(path)


def discard(df: DataFrame) -> None:
    """Runs the plan and keeps nothing: for timings."""
    df.write.format("noop").mode("overwrite").save()
