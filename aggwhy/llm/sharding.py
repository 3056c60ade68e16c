"""Sharding by sampled splitters.

Keys are hashes of the texts, so equal texts stand together. A size-weighted sample of keys gives quantile boundaries;
records fall in the ranges between them. A range that holds over twice its share of the bytes is subdivided by a second
hash of the keys, and a piece that is still too full (copies of one text) by the ids. The pieces are then dealt to the
shards, largest first, onto the shard with the fewest bytes.

Defined cases: rows that repeat both id and text are never parted; a null text has size 1 and the checksum of the empty text; rows that repeat an id are rows of their own;
an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common as C

SHARDS = 8
RANGES = 64  # ranges for each shard
SAMPLE = 8192  # expected keys drawn; this and the number of ranges bound what the driver holds
CELL = 50_000  # rows that are numbered together


def splitters(base: DataFrame, total: int, ranges: int, sample: int = SAMPLE) -> np.ndarray:
    """Boundaries (keys) of about equal bytes from a size-weighted sample."""
    chance = F.least(F.lit(1.0), F.col("size") * F.lit(sample / total))
    draw = F.pmod(F.xxhash64("doc_id", "key", F.lit(7)), F.lit(1 << 52)) / F.lit(float(1 << 52))
    rows = base.where(draw < chance).select("key", F.greatest(F.col("size").cast("double"), F.lit(total / sample)).alias("w")).groupBy("key").agg(F.sum("w").alias("w")).toPandas()
    rows = rows.sort_values("key")
    if rows.empty:
        return np.zeros(0, np.int64)
    at = np.searchsorted(np.cumsum(rows["w"].to_numpy()), np.arange(1, ranges) * rows["w"].sum() / ranges)
    return np.unique(rows["key"].to_numpy()[np.minimum(at, len(rows) - 1)])


def _divided(base: DataFrame, by: list[str], into: str, seed: int, hashed: list[str], share: float) -> DataFrame:
    """base with a column `into`: the piece of a group (by) that holds over twice the share of bytes, by a hash; 0 else.
    At most 1 / share groups can be that full, so their table is small."""
    full = base.groupBy(*by).agg(F.sum("size").alias("bytes")).where(F.col("bytes") > 2 * share)
    full = full.select(*by, F.ceil(F.col("bytes") / share).cast("int").alias("pieces"))
    return base.join(F.broadcast(full), by, "left").withColumn(into, F.when(F.col("pieces").isNull(), 0).otherwise(F.pmod(F.xxhash64(F.lit(seed), *hashed), F.col("pieces"))).cast("int")).drop("pieces")


def shard_by_bytes(docs: DataFrame, shards: int = SHARDS, ranges: int = RANGES) -> DataFrame:
    """(doc_id, size, text_crc32, key, shard, slot), one row per row of docs. ranges: for each shard."""
    spark = docs.sparkSession
    text = F.coalesce("text", F.lit(""))
    base = C.written(C.texts_of(docs).select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("key")))
    total = base.agg(F.sum("size")).first()[0]
    if not total:
        return base.withColumns({"shard": F.lit(0), "slot": F.lit(0).cast("long")})
    count = shards * ranges
    cuts, share = splitters(base, total, count, max(SAMPLE, 16 * count)), total / count

    @F.pandas_udf("int")
    def range_of(key: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(cuts, key.to_numpy(), "right"))

    base = base.withColumn("atom", range_of("key"))
    base = _divided(base, ["atom"], "part", 3, ["key"], share)
    base = _divided(base, ["atom", "part"], "sub", 5, ["key", "doc_id"], share)
    own = ["atom", "part", "sub"]
    base = C.written(base)
    atoms = base.groupBy(*own).agg(F.sum("size").alias("bytes"), F.count("*").alias("rows")).collect()
    load = [(0, s) for s in range(shards)]
    place = []
    for a in sorted(atoms, key=lambda a: (-a["bytes"], a["atom"], a["part"], a["sub"])):
        bytes_, s = heapq.heappop(load)
        place.append((a["atom"], a["part"], a["sub"], s))
        heapq.heappush(load, (bytes_ + a["bytes"], s))
    where = spark.createDataFrame(place, "atom int, part int, sub int, shard int")
    most = max(a["rows"] for a in atoms)
    cell = F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(most // CELL + 1)).alias("cell")
    rows = base.join(F.broadcast(where), own).select("*", cell)  # a few times `count` rows
    by = ["shard", *own, "cell"]
    starts = rows.groupBy(*by).agg(F.count("*").alias("n"))
    starts = starts.select(*by, (F.sum("n").over(Window.partitionBy("shard").orderBy(*own, "cell").rowsBetween(Window.unboundedPreceding, -1))).alias("before"))
    rank = F.row_number().over(Window.partitionBy(*by).orderBy("key", "doc_id", "size")) - 1
    return rows.withColumn("rank", rank).join(starts, by).select("doc_id", "size", "text_crc32", "key", "shard", (F.col("rank") + F.coalesce("before", F.lit(0))).cast("long").alias("slot"))


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shard_by_bytes(C.table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
