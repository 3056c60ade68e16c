"""What the two classifiers share: the split, the bounded sample of labelled rows, and the scoring frame."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common as C

SAMPLE = 4000  # labelled rows that a model is fitted on at most; the bound is a parameter of each fit


def held_out() -> Column:
    """Every fifth document by the checksum of its id."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 5 == 0


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, featurise: Callable, schema: str, limit: int = SAMPLE) -> pd.DataFrame:
    """Features of at most `limit` labelled documents outside the held-out fold, drawn by a hash of the id. featurise maps
    batches of (y, text) to rows of schema, of bounded size each. Only this sample comes to the driver, as features. Of
    rows that repeat an id, the smallest text stands for the document."""
    rows = labels.select(labels["doc_id"].cast("long").alias("doc_id"), labels[label].cast("int").alias("y")).where("y IN (0, 1) AND doc_id IS NOT NULL").where(~held_out())
    rows = rows.groupBy("doc_id").agg(F.max("y").alias("y"))
    rows = rows.orderBy(F.xxhash64("doc_id", F.lit(99)), "doc_id").limit(limit)
    picked = C.texts_of(docs).join(F.broadcast(rows), "doc_id").groupBy("doc_id", "y").agg(F.min("text").alias("text"))  # at most `limit` rows
    return picked.select("y", "text").mapInArrow(featurise, schema).toPandas()


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(x, -30, 30)))


class Adam:
    def __init__(self, params: dict[str, np.ndarray], rate: float):
        self.params, self.rate, self.t = params, rate, 0
        self.m = {k: np.zeros_like(v) for k, v in params.items()}
        self.v = {k: np.zeros_like(v) for k, v in params.items()}

    def step(self, grads: dict[str, np.ndarray]) -> None:
        self.t += 1
        for k, g in grads.items():
            self.m[k] += 0.1 * (g - self.m[k])
            self.v[k] += 0.001 * (g * g - self.v[k])
            self.params[k] -= self.rate * (self.m[k] / (1 - 0.9**self.t)) / (np.sqrt(self.v[k] / (1 - 0.999**self.t)) + 1e-8)
