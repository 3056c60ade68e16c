"""Windows and buckets of times near a boundary: the checking engine rounds seconds, and so do the queries."""

from __future__ import annotations

import datetime as dt

import duckdb
import pandas as pd
import pytest
from pyspark.sql import SparkSession

from aggwhy import catalog


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()


@pytest.mark.parametrize("name", ["tumbling", "sliding", "stream_states", "stream_sliding", "stream_closed", "sen1_result", "sen1_tuple_influence"])
def test_times_near_a_boundary(spark, tmp_path, name):
    start, half = dt.datetime(2024, 1, 1), dt.timedelta(hours=6)
    near = [dt.timedelta(microseconds=x) for x in (-1_000_000, -500_001, -500_000, -499_999, -1, 0, 1, 499_999, 500_000)]
    times = sorted(t for k in range(1, 90) for t in (start + k * half + d for d in near))
    rows = [(i, t, i * 7 % 122, "ab"[i % 2], float(i * 37 % 1000) / 4, f'{{"k": {i % 100}}}') for i, t in enumerate(times)]
    pd.DataFrame(rows, columns=["event_id", "ts", "user_id", "event_type", "value", "props"]).astype({"ts": "datetime64[us]"}).to_parquet(tmp_path / "events.parquet", index=False)
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    want = con.execute(catalog.ORACLES[name]).fetchall()
    got = [tuple(r) for r in catalog.QUERIES[name](spark, str(tmp_path)).collect()]
    assert sorted(got) == sorted(want)
