"""Searches over units of attributes with more values than they take by default, where the caller allows them."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import SparkSession

from aggwhy import experiments, spaces
from aggwhy.aggregates import Avg, Sum
from aggwhy.attrs import MOST_VALUES
from aggwhy.explain import Session
from aggwhy.lattice import grow_box
from aggwhy.model import Labels, QuerySpec
from aggwhy.tree import MOST_CODES


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").getOrCreate()


@pytest.fixture(scope="module")
def many(spark):
    """Rows over 1.3 times the default number of keys, as a table here and as a session."""
    r, count = np.random.default_rng(8), int(1.3 * MOST_VALUES)
    key = np.concatenate([np.arange(count), r.integers(0, count, count // 4)])
    rows = pd.DataFrame({"g": r.integers(0, 5, len(key)), "key": key, "tag": r.integers(0, 4, len(key)), "val": r.integers(1, 100, len(key))})
    rows.loc[(rows.g < 2) & (rows.key % 997 == 0) & (rows.tag < 3), "val"] += 5000
    rows["tag"] = "t" + rows["tag"].astype(str)
    spec, labels = QuerySpec(spark.createDataFrame(rows), "g", Sum(), "val", ("key", "tag")), Labels({0: 1.0, 1: 1.0}, [2, 3])
    session = Session(spec, labels, ["key", "tag"], kinds={"key": "discrete"}, most_values=MOST_CODES)
    yield rows[rows.g < 4], session
    session.close()


@pytest.mark.parametrize("c", [0, 0.5, 1])
def test_pairs_over_many_values(many, c):
    rows, session = many
    got = session.explain(c, "exhaustive", max_clauses=2, max_values=1)
    want = []
    for own in (["key"], ["tag"], ["key", "tag"]):
        x = rows.groupby([*own, "g"])["val"].agg(["sum", "size"])
        inf = (x["sum"] / x["size"] ** c).unstack("g").fillna(0.0)
        want += (0.25 * (inf[0] + inf[1]) - 0.5 * inf[[2, 3]].abs().max(axis=1)).to_list()
    assert [f.influence for f in got.ranked] == pytest.approx(sorted(want, reverse=True)[:10])
    assert got.metrics["complete"] and got.metrics["scored"] == len(want) > MOST_VALUES


def test_spending_takes_customers_and_suppliers_by_the_million(spark):
    session = experiments.spending(spark, "/root/testdata/sf0.001")
    assert session.most_values == MOST_CODES
    session.close()


@pytest.mark.parametrize("c", [0.2, 1])
def test_bottomup_over_many_values(many, c):
    rows, session = many
    got = session.explain(c, "bottomup").ranked[0]
    hit = rows
    for a, q in got.pred.clauses:
        hit = hit[hit[a].isin(q.items)]
    d = [hit["val"][hit.g == g].sum() / max(1, (hit.g == g).sum()) ** c for g in range(4)]
    assert got.influence == pytest.approx(0.25 * (d[0] + d[1]) - 0.5 * max(d[2:]))
    x = rows.groupby(["key", "g"])["val"].agg(["sum", "size"])
    inf = (x["sum"] / x["size"] ** c).unstack("g").fillna(0.0)
    assert got.influence >= (0.25 * (inf[0] + inf[1]) - 0.5 * inf[[2, 3]].max(axis=1)).max() * (1 - 1e-9)
    assert len(got.pred.by["key"].items) > 1


@pytest.mark.parametrize("agg", [Sum(), Avg()])
def test_values_that_change_groups_alike_grow_as_each_alone(spark, monkeypatch, agg):
    """Boxes over copies of the same rows under other keys: those of greedy growth that tries every value."""
    monkeypatch.setattr(spaces, "ALIKE", 3)
    monkeypatch.setattr(spaces, "WIDE", 0)
    r = np.random.default_rng(6)
    one = pd.DataFrame({"g": r.integers(0, 6, 150), "key": r.integers(0, 40, 150), "tag": r.integers(0, 3, 150), "val": r.integers(-20, 90, 150)})
    rows = pd.concat([one.assign(key=one.key + 40 * k) for k in range(4)])
    session = Session(QuerySpec(spark.createDataFrame(rows), "g", agg, "val", ("key", "tag")), Labels({0: 1.0, 1: 1.0, 2: 1.0}, [3, 4, 5]), ["key", "tag"], kinds={"key": "discrete", "tag": "discrete"})
    lat, fewer = session.lattice(), 0
    for dims in (("key",), ("key", "tag")):
        units = lat.tables([dims])[dims]
        at, g = np.nonzero(units.rows)
        space = spaces.Space(units.codes[at], g, {"rows": units.rows[at, g], **{p: x[at, g] for p, x in units.state.items()}}, lat.groups, [False] * len(dims), [lat.domain[a].size for a in dims])
        some, kind = spaces._alike(*(lambda first: (first, np.diff(np.append(first, len(space.slots[0])))))(np.unique(space.slots[0] // space.G, return_index=True)[1]), space.slots[0] % space.G, {p: np.bincount(space.slot[0], x) for p, x in space.parts.items()})
        fewer += len(some) < len(kind)
        for c in (0.0, 0.5, 1.0):
            for seed in range(0, len(units.rows), 17):
                masks, score = space.grow(units.codes[seed], c)
                want, best = grow_box(units, lat.groups, lat.domain, seed, c)
                assert score == pytest.approx(best) or score == best
                assert all((m == w).all() for m, w in zip(masks, want.values(), strict=True)), (dims, c, seed)
    assert fewer
    session.close()
