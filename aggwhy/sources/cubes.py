"""Nested planted cubes as a Spark data source: the synthetic experiment at any size, without a table.

spark.dataSource.register(PlantedCubes)
spark.read.format("planted_cubes").options(groups=10, rows=2000, dims=2, mean=80).load()
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

BLOCK = 100_000  # rows of one partition at most, so a group of any size is spread
SHARE = 0.25  # of a group's rows in the outer cube, and of the outer cube's rows in the inner one


class Block(InputPartition):
    def __init__(self, group: int, at: int, rows: int):
        super().__init__((group, at))
        self.group, self.at, self.rows = group, at, rows


def boxes(dims: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Outer and inner cube as arrays of (lo, hi) for each dimension, on 0 to 100; attributes are uniform, so volumes are shares."""
    rng = np.random.default_rng([seed, dims])
    side = 100 * SHARE ** (1 / dims)
    lo = rng.uniform(0, 100 - side, dims)
    inner = lo + rng.uniform(0, side - side * SHARE ** (1 / dims), dims)
    return np.stack([lo, lo + side], 1), np.stack([inner, inner + side * SHARE ** (1 / dims)], 1)


class PlantedCubes(DataSource):
    """Columns g, v, a1 .. ad, is_outer, is_inner. Options: groups (10; the first half is planted), rows of a group
    (2000), dims (2), mean of the inner cube (80), noise (10; the deviation of all values), calm (the deviation of normal
    values, the noise by default), seed (1). Normal values have mean 10; the outer cube lies half way to the inner one.
    Equal options give equal rows, however often a block is read."""

    @classmethod
    def name(cls) -> str:
        return "planted_cubes"

    def schema(self) -> str:
        a = ", ".join(f"a{k + 1} double" for k in range(int(self.options.get("dims", 2))))
        return f"g int, v double, {a}, is_outer boolean, is_inner boolean"

    def reader(self, schema) -> DataSourceReader:
        return CubeReader(dict(self.options))


class CubeReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        whole = lambda k, d: int(options.get(k, d))
        self.groups, self.rows, self.dims, self.seed = whole("groups", 10), whole("rows", 2000), whole("dims", 2), whole("seed", 1)
        self.mean, self.noise = float(options.get("mean", 80)), float(options.get("noise", 10))
        self.calm = float(options.get("calm", self.noise))
        if min(self.groups, self.dims) < 1 or self.rows < 0:
            raise ValueError("groups and dims need 1 or more, rows 0 or more")

    def partitions(self) -> list[Block]:
        out = [Block(g, at, min(BLOCK, self.rows - at)) for g in range(self.groups) for at in range(0, self.rows, BLOCK)]
        return out or [Block(0, 0, 0)]

    def read(self, part: Block) -> Iterator[pa.RecordBatch]:
        rng = np.random.default_rng([self.seed, part.group, part.at])
        a = rng.uniform(0, 100, (part.rows, self.dims))
        outer, inner = (((a >= b[:, 0]) & (a < b[:, 1])).all(1) & (part.group < self.groups // 2) for b in boxes(self.dims, self.seed))
        mean = np.where(inner, self.mean, np.where(outer, (self.mean + 10) / 2, 10.0))
        v = mean + rng.standard_normal(part.rows) * np.where(outer, self.noise, self.calm)
        cols = [pa.array(np.full(part.rows, part.group, np.int32)), pa.array(v), *(pa.array(np.ascontiguousarray(x)) for x in a.T), pa.array(outer), pa.array(inner)]
        yield pa.RecordBatch.from_arrays(cols, ["g", "v", *(f"a{k + 1}" for k in range(self.dims)), "is_outer", "is_inner"])
