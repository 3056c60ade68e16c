"""The bottom-up search with a level's units in the executors gives the answers of the units held on the driver, also where
the driver would refuse them."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import SparkSession

from aggwhy import lattice
from aggwhy.aggregates import Avg, Sum
from aggwhy.explain import Session
from aggwhy.model import Labels, QuerySpec
from aggwhy.spaces import Packing, Space


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").getOrCreate()


def rows_of(seed: int, n: int = 900) -> pd.DataFrame:
    r = np.random.default_rng(seed)
    rows = pd.DataFrame({"a": [f"x{k}" for k in r.integers(0, 5, n)], "b": [None if k == 40 else f"y{k}" for k in r.integers(0, 41, n)], "d": r.integers(0, 9, n), "g": r.integers(0, 6, n)})
    rows["v"] = r.integers(0, 60, n) + 300 * ((rows.g < 3) & rows.a.isin(["x1", "x2"]) & rows.d.between(2, 5))
    return rows


@pytest.mark.parametrize("agg", [Sum(), Avg()])
def test_levels_in_the_executors(spark, monkeypatch, agg):
    spec = QuerySpec(spark.createDataFrame(rows_of(1)), "g", agg, "v", ("a", "b", "d"))
    got = {}
    for held in (10**9, 0):
        monkeypatch.setattr(lattice, "MOST_HELD", held)
        if not held:
            monkeypatch.setattr(lattice, "MOST_UNITS", 10)  # the driver takes no table
        session = Session(spec, Labels({0: 1.0, 1: 1.0, 2: 1.0}, [3, 4, 5]), ["a", "b", "d"])
        for c in (1.0, 0.3):
            got[held, c] = session.explain(c, "bottomup", max_clauses=2)
        session.close()
    for c in (1.0, 0.3):
        one, two = got[10**9, c], got[0, c]
        assert [f.pred for f in one.ranked] == [f.pred for f in two.ranked]
        assert [f.influence for f in one.ranked] == pytest.approx([f.influence for f in two.ranked], rel=1e-12)
        assert {k: one.metrics[k] for k in ("units", "pruned", "merges", "depth")} == {k: two.metrics[k] for k in ("units", "pruned", "merges", "depth")}


@pytest.mark.parametrize("ranged", [False, True])
def test_growth_of_many_values_keeps_its_scores(ranged):
    """A value that changes few of many groups is scored from these groups alone, and only again when they change."""
    r = np.random.default_rng(7)
    G, n, sizes = 40, 6000, [700, 4]

    class Flat:
        agg, lam, out, v = Sum(), 0.5, np.arange(G) < 15, np.ones(G)
        full = {"n": np.full(G, 500.0), "s": np.full(G, 1e6)}
        before = np.full(G, 1e6)
        score = lattice.Groups.score

    keys = np.unique(np.stack([r.integers(0, 700, n), r.integers(0, 4, n), r.integers(0, G, n)], 1), axis=0)
    codes, g = keys[:, :2], keys[:, 2]
    rows, s = r.integers(1, 4, len(keys)).astype(float), r.integers(0, 500, len(keys)) + 900.0 * ((codes[:, 0] % 9 == 0) & (g < 15))
    groups = Flat()
    units, at = np.unique(codes, axis=0, return_inverse=True)
    wide = {p: np.zeros((len(units), G)) for p in ("n", "s")}
    wide["n"][at.ravel(), g], wide["s"][at.ravel(), g] = rows, s
    domain = {a: lattice.Attribute(a, "ordinal" if ranged else "discrete", None, None, tuple(range(k))) for a, k in zip("ab", sizes, strict=True)}
    table = lattice.Units(("a", "b"), units, wide, wide["n"], wide["n"])
    space = Space(codes, g, {"rows": rows, "n": rows, "s": s}, groups, [ranged, ranged], sizes)
    for c in (1.0, 0.2):
        for seed in (3, 900):
            want, x = lattice.grow_box(table, groups, domain, seed, c)
            masks, y = space.grow(units[seed].tolist(), c)
            assert y == pytest.approx(x, rel=1e-12) and all((m == w).all() for m, w in zip(masks, want.values(), strict=True))


def test_codes_in_words():
    r = np.random.default_rng(0)
    sizes = [2**40, 2**30, 5, 2**50]
    codes = np.stack([r.integers(0, k, 50) for k in sizes], 1)
    pack = Packing(sizes)
    keys = pack.pack(codes, 4)
    assert len(pack.words) == 3 and (pack.unpack(keys) == codes).all()
    assert [tuple(x) for x in codes[np.lexsort(keys[::-1])]] == sorted(map(tuple, codes))
