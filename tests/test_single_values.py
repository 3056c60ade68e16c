"""Conjunctions of single values are scored in the executors: the driver holds no table of their units."""

from __future__ import annotations

import itertools

import numpy as np
import pytest
from pyspark.sql import SparkSession

from aggwhy.aggregates import Sum
from aggwhy.explain import Session
from aggwhy.model import Labels, QuerySpec


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").getOrCreate()


def test_pairs_of_single_values(spark):
    r = np.random.default_rng(2)
    pick = lambda k: None if (x := int(r.integers(0, k + 1))) == k else f"x{x}"
    rows = [(int(r.integers(0, 4)), int(r.integers(-50, 90)), pick(3), pick(5), pick(9)) for _ in range(600)]
    session = Session(QuerySpec(spark.createDataFrame(rows, "g int, val int, a string, b string, d string"), "g", Sum(), "val", ("a", "b", "d")), Labels({0: 1.0, 1: 1.0}, [2, 3]), ["a", "b", "d"])
    got = session.explain(0.5, "exhaustive", max_clauses=2, max_values=1)
    want = {}
    for k in (1, 2):
        for attrs in itertools.combinations(range(2, 5), k):
            for vals in {tuple(x[i] for i in attrs) for x in rows} - {v for v in {tuple(x[i] for i in attrs) for x in rows} if None in v}:
                own = [[x[1] for x in rows if x[0] == g and tuple(x[i] for i in attrs) == vals] for g in range(4)]
                d = [sum(y) / len(y) ** 0.5 if y else 0.0 for y in own]
                want[tuple(zip(attrs, vals, strict=True))] = 0.5 * (d[0] + d[1]) / 2 - 0.5 * max(abs(d[2]), abs(d[3]))
    assert [f.influence for f in got.ranked] == pytest.approx(sorted(want.values(), reverse=True)[:10])
    assert got.metrics["complete"] and got.metrics["scored"] == len(want) and not session.lattice().kept
