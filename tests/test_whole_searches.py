"""Named searches go through everything that they are named for."""

from __future__ import annotations

import pytest
from pyspark.sql import SparkSession

from aggwhy import catalog


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").getOrCreate()


def test_sensor_search_finds_the_failing_sensor(spark):
    got = catalog.QUERIES["sen2_tree"](spark, "/root/testdata/sf0.01").collect()
    assert all("18" in r.predicate and r.share_of_best > 0.95 for r in got)


def test_best_so_far_ends_at_the_exhaustive_best(spark):
    sf = "/root/testdata/sf0.01"
    rows = catalog.QUERIES["convergence_2h"](spark, sf).collect()
    spec, labels = catalog.W.synth(spark, sf, 2, "H")
    session = catalog.Session(spec, labels, ["b1", "b2"])
    for c in (0.0, 0.1, 0.5):
        own = sorted((r for r in rows if r.c == c), key=lambda r: r.step)
        assert own[-1].influence == pytest.approx(session.explain(c, "exhaustive").ranked[0].influence)
        assert [r.influence for r in own] == sorted(r.influence for r in own)
