"""Shared helpers: reading the tables, sizing the work, cutting lineage, packed exchanges."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PART_BYTES = 2 << 20  # stored bytes of a table that one part (a group handed to Python) stands for
PACKED = "bucket long, part long, a binary, b binary, c binary"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def texts_of(docs: DataFrame) -> DataFrame:
    """doc_id and text alone, whatever else the table holds."""
    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"))


def parts_for(df: DataFrame, part_bytes: int = PART_BYTES) -> int:
    """Number of parts for a table, by the size that Catalyst states for it (no job runs)."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(8, size // part_bytes + 1)


def part_column(parts: int) -> Column:
    """Group of a row: by id and by a hash of the text, so that rows that repeat one id are spread too."""
    return F.pmod(F.xxhash64("doc_id", F.xxhash64("text")), F.lit(parts)).alias("part")


def scratch(spark: SparkSession) -> str:
    """A new folder below spark.checkpoint.dir, which all executors share. Only a session on one machine may leave the
    setting out; it gets a temporary folder."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir is not set: a cluster needs a folder that all executors share")
    return f"{(root or tempfile.mkdtemp(prefix='aggwhy-')).rstrip('/')}/{uuid.uuid4().hex}"


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names that the table does not have, made from the given ones."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def written(df: DataFrame, path: str | None = None) -> DataFrame:
    """The rows as a table in the shared folder: cuts the lineage in a way that survives lost executors."""
    spark = df.sparkSession
    path = path or scratch(spark)
    df.write.mode("overwrite").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def scatter(part: int, bucket: np.ndarray, order: np.ndarray, *columns: list[np.ndarray]) -> list[tuple]:
    """Rows (bucket, part, blobs ...), one for each bucket that has items. order sorts the items by bucket (stable);
    a column is a fixed-width array, sent as its bytes in that order."""
    if not len(order):
        return []
    b = bucket[order]
    cut = np.flatnonzero(np.concatenate([[True], b[1:] != b[:-1]]))
    ends = np.append(cut[1:], len(b))
    blobs = []
    for col in columns:
        raw, width = col[order].tobytes(), col.dtype.itemsize
        blobs.append([raw[s * width : e * width] for s, e in zip(cut.tolist(), ends.tolist(), strict=True)])
    return list(zip(b[cut].tolist(), [part] * len(cut), *blobs, strict=True))


def packed(rows: list[tuple]) -> pa.Table:
    """Rows of (bucket, part, up to three blobs) as a table of the schema PACKED."""
    cols = list(zip(*rows, strict=True)) if rows else [(), ()]
    blobs = [*cols[2:], *[[None] * len(rows)] * (5 - len(cols))]
    return pa.table({"bucket": pa.array(cols[0], pa.int64()), "part": pa.array(cols[1], pa.int64())} | {n: pa.array(x, pa.binary()) for n, x in zip("abc", blobs, strict=True)})


def rows_of(col: pa.ChunkedArray, dtype: str) -> list[np.ndarray]:
    return [np.frombuffer(x or b"", dtype) for x in col.to_pylist()]


def joined(arrays: list[np.ndarray], dtype: str) -> np.ndarray:
    return np.concatenate(arrays) if arrays else np.zeros(0, dtype)
