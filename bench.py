"""Headline queries on $BENCH_SF_DIR: one JSON line with seconds a query, after one warm-up."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

HEADLINE = ("range_topk", "nn_topk", "inf_topk", "range_topk_cn", "single_set_topk", "merge_range_topk", "merge_nn_topk", "batch_queries", "pair_skyline_region", "grouped_probe_range", "object_bound_range", "feature_combo_range", "grouped_probe_nn", "merge_inf_topk", "grouped_probe_inf", "five_sets_topk")


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from neighborank.plans import registry

    queries, took = registry.queries(), {}
    began = time.perf_counter()
    for mode in ("un", "cn"):
        registry.indexed(spark, sf_dir, mode=mode)
    took["build_two_indexes"] = round(time.perf_counter() - began, 3)
    for name in HEADLINE:
        began = time.perf_counter()
        queries[name](spark, sf_dir).collect()
        took[name] = round(time.perf_counter() - began, 3)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))
    spark.stop()


if __name__ == "__main__":
    main()
