"""Queries that made their rows up read a given table now, and equal their SQL on it."""

from __future__ import annotations

import os

import duckdb
import pytest
from pyspark.sql import SparkSession

from aggwhy import catalog
from aggwhy.plans.sql import clauses_of

SF = "/root/testdata/sf0.01"
NAMES = ["clause_maps", "enum_ranges", "source_cubes", "syn2_threshold_curve", "syn_sample_rate", "toy_predicate_influence", "toy_result", "toy_tuple_influence", "udtf_clauses"]


@pytest.fixture(scope="module")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()


@pytest.mark.parametrize("name", [*NAMES, "subset_enumeration"])
def test_reads_its_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="(?i)path|not found"):
        catalog.QUERIES[name](spark, str(tmp_path)).collect()
    got = sorted(map(tuple, catalog.QUERIES[name](spark, SF).collect()), key=str)
    if name in NAMES:
        con = duckdb.connect()
        for t in os.listdir(SF):
            con.execute(f"CREATE VIEW {t.split('.')[0]} AS SELECT * FROM '{SF}/{t}'")
        want = sorted(con.execute(catalog.ORACLES[name]).fetchall(), key=str)
        assert len(got) == len(want) and all(x == (pytest.approx(y, rel=1e-9) if isinstance(y, float) else y) for r, q in zip(got, want, strict=True) for x, y in zip(r, q, strict=True))
    assert got


def test_clauses_of_a_text():
    assert clauses_of("s IN ('a) AND (b', 'c') AND (x >= 1 AND x <= 2)") == ["s IN ('a) AND (b', 'c')", "x >= 1 AND x <= 2"]
