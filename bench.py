"""Headline queries, timed; prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) names the tables, BENCH_CPUS the
cores. ``python bench.py experiments [name ...]`` runs experiment workloads instead and
prints a JSON line per measurement.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

from pyspark.sql import SparkSession

HEADLINE = (
    "min_union_people", "beta_auto_gen2_5", "beta_null_pattern_gen2_5", "beta_partition1_gen2_5", "beta_partition1_np_gen2_5", "beta_pivot_gen2_5",
    "beta_ordered_rollup", "beta_auto_wide_union", "beta_auto_gen2_wide40", "beta_auto_gen2_5_nokey", "beta_auto_docs_meta", "beta_auto_crm1", "cube_beta", "kappa_entities", "windowed_events",
)


#: A query is run again (up to BENCH_RUNS times; the first run then only warms up) until it has taken this long.
REPEAT_SECONDS = 20


def session() -> SparkSession:
    cores = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.sql.shuffle.partitions", cores)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session()
    if sys.argv[1:2] == ["experiments"]:
        from nullfuse import experiments

        for row in experiments.run_all(spark, sf_dir, sys.argv[2:]):
            print(json.dumps(row), flush=True)
        return
    from nullfuse.catalogue import QUERIES

    took: dict[str, float] = {}
    for name in HEADLINE:
        runs = []
        for _ in range(int(os.environ.get("BENCH_RUNS", "3"))):
            began = time.perf_counter()
            QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
            runs.append(time.perf_counter() - began)
            if sum(runs) > REPEAT_SECONDS:
                break
        took[name] = round(statistics.median(runs[1:] or runs), 3)
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rstrip("/").rsplit("/", 1)[-1]}))


if __name__ == "__main__":
    main()
