"""The planted data source, and labels kept over a stream, against plain loops."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from aggwhy import scorer
from aggwhy.aggregates import Sum
from aggwhy.model import Interval, Labels, Predicate, QuerySpec, input_groups
from aggwhy.sources.cubes import BLOCK, CubeReader, PlantedCubes, boxes
from aggwhy.streaming import states


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()


def test_planted_cubes(spark):
    spark.dataSource.register(PlantedCubes)
    df = spark.read.format("planted_cubes").options(groups=4, rows=3000, dims=3, mean=80, calm=0).load()
    rows = df.toPandas()
    assert len(rows) == 12000 and rows.equals(df.toPandas())
    hot = rows[rows.g < 2]
    assert abs(hot.is_outer.mean() - 0.25) < 0.03 and abs(hot.is_inner.sum() / hot.is_outer.sum() - 0.25) < 0.05
    assert not rows[rows.g >= 2].is_outer.any() and (rows[~rows.is_outer].v == 10).all() and (rows.is_outer | ~rows.is_inner).all()
    assert abs(hot[hot.is_inner].v.mean() - 80) < 2 and abs(hot[hot.is_outer & ~hot.is_inner].v.mean() - 45) < 2
    outer, inner = boxes(3, 1)
    box = lambda b: Predicate.of(**{f"a{k + 1}": Interval(*x, closed=False) for k, x in enumerate(b.tolist())})
    spec = QuerySpec(df, "g", Sum(), "v", ("a1", "a2", "a3"))
    own = input_groups(spec, Labels({0: 1.0, 1: 1.0}, [2, 3]))
    for c, want in ((0.0, 0), (0.9, 1)):  # a larger c turns the answer from the outer cube to the inner one
        got = scorer.conditional(own, spec.agg, [box(outer), box(inner)], c).orderBy(F.desc("influence")).first().pred_id
        assert got == want
    assert spark.read.format("planted_cubes").options(rows=0).load().count() == 0
    assert [p.rows for p in CubeReader({"groups": "1", "rows": str(2 * BLOCK + 5)}).partitions()] == [BLOCK, BLOCK, 5]


def _events(spark, folder, name, rows):
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, event_type string, value double").toPandas().astype({"ts": "datetime64[us]"}).to_parquet(f"{folder}/{name}.parquet", index=False)


def test_stream_labels_follow_the_rule(spark, tmp_path):
    import datetime as dt

    rng, start, rows = np.random.default_rng(3), dt.datetime(2024, 1, 1), []
    for h in range(60):
        for kind in ("a", "b"):
            rows += [(len(rows), start + dt.timedelta(hours=h, minutes=int(m)), kind, round(float(rng.normal(500 if (kind, h) == ("a", 30) else 50, 5)), 2)) for m in rng.integers(0, 60, 8)]
    data = tmp_path / "in"
    data.mkdir()
    _events(spark, data, "events", rows)
    got = {(r.event_type, r.w): (r.n, r.s, r.label) for r in states.replay_labels(spark, str(data), 1, str(tmp_path / "out")).collect()}
    first, want = int(start.replace(tzinfo=dt.timezone.utc).timestamp()) // 3600, {}
    for kind in ("a", "b"):
        kept = []
        for h in range(58):  # the watermark stands an hour before the last event, inside window 58
            own = [round(v * 100) for _, t, k, v in rows if k == kind and t < start + dt.timedelta(hours=h + 1) and t >= start + dt.timedelta(hours=h)]
            x, label = sum(own) / len(own), "new"
            if len(kept) >= 3:
                d = x - np.mean(kept)
                label = "high" if d > 3 * np.std(kept, ddof=1) else "low" if d < -3 * np.std(kept, ddof=1) else "normal"
            if label in ("new", "normal"):
                kept = [*kept, x][-5:]
            want[kind, first + h] = (len(own), sum(own), label)
    assert got == want and got["a", first + 30][2] == "high"

    # a later file: the state goes on, and no window is labelled twice
    _events(spark, data, "events2", [(9000 + h, start + dt.timedelta(hours=60 + h), "a", 50.0) for h in range(10)])
    more = states.replay_labels(spark, str(data), 1, str(tmp_path / "out")).collect()
    assert len(more) == len({(r.event_type, r.w) for r in more}) > len(got)
    assert {(r.event_type, r.w): (r.n, r.s, r.label) for r in more}.items() >= got.items()
    assert [r.label for r in more if (r.event_type, r.w) == ("a", first + 60)] != ["new"]
