"""The bottom-up search without pruning gives the best box of signed sums, which greedy growth alone misses."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import SparkSession

from aggwhy import lattice
from aggwhy.aggregates import Sum
from aggwhy.explain import Session
from aggwhy.model import Labels, QuerySpec


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").getOrCreate()


@pytest.mark.parametrize("dims", [2, 3])
def test_best_box_of_signed_sums(spark, dims):
    attrs, greedy_missed = [f"a{k}" for k in range(dims)], 0
    for seed in range(3):
        r = np.random.default_rng(seed)
        rows = pd.DataFrame({a: r.integers(0, 7, 2000) for a in attrs} | {"g": r.integers(0, 4, 2000), "v": r.integers(-100, 101, 2000)})
        session = Session(QuerySpec(spark.createDataFrame(rows), "g", Sum(), "v", tuple(attrs)), Labels({0: 1.0, 1: 1.0}, [2, 3]), attrs)
        for c in (0.0, 0.3, 1.0):
            want = session.explain(c, "exhaustive").ranked[0].influence
            assert session.explain(c, "bottomup", prune="off").ranked[0].influence == pytest.approx(want, rel=1e-12)
            greedy_missed += lattice.bottom_up(session.lattice(), c, "off").ranked[0].influence < want * (1 - 1e-9)
    assert greedy_missed


def test_best_box_of_positive_sums_by_slabs(spark):
    """Three attributes take no more slabs than the first one has clauses: a search box by box took thousands of nodes."""
    attrs, r = ["a0", "a1", "a2"], np.random.default_rng(4)
    rows = pd.DataFrame({a: r.integers(0, 9, 3000) for a in attrs} | {"g": r.integers(0, 4, 3000)})
    rows["v"] = r.integers(0, 100, 3000) + 40 * ((rows.g < 2) & rows.a0.between(2, 5) & rows.a1.between(1, 6) & (rows.a2 > 3))
    session = Session(QuerySpec(spark.createDataFrame(rows), "g", Sum(), "v", tuple(attrs)), Labels({0: 1.0, 1: 1.0}, [2, 3]), attrs)
    for c in (0.1, 0.5):
        got = session.explain(c, "bottomup")
        assert got.ranked[0].influence == pytest.approx(session.explain(c, "exhaustive").ranked[0].influence, rel=1e-12)
        assert 0 < got.metrics["nodes"] <= 45
