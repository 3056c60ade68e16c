"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from aggwhy import catalog

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = ["syn2_result", "syn2_exhaustive_c05", "syn2_exhaustive_c01", "syn2_bottomup_c05", "syn2pos_bottomup_c02", "syn2_tree", "session_sweep", "sen1_best_clause_c1", "exp_best_clauses_c05", "exp_accuracy", "syn2_score_recompute", "syn2_score_conditional", "dims_mi", "sen2_tree", "exp12_exhaustive_pairs_c05"]


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    catalog.QUERIES["syn2_result"](spark, SF).count()  # warm-up
    took = {}
    for name in HEADLINE:
        start = time.time()
        catalog.QUERIES[name](spark, SF).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - start, 3)
    print(json.dumps({"metric": "headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF}))


if __name__ == "__main__":
    main()
