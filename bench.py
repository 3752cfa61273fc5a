"""Headline figures: one JSON line with the seconds of each query at $BENCH_SF_DIR on local[$BENCH_CPUS].

A point is one epoch of the shared monitor (committed, answers written) or of the R-tree baseline (updates and all searches), from
structures built before the clock starts, over 100,000 objects and 10,000 queries where the tables have as many.
"""

from __future__ import annotations

import json
import os

from pyspark.sql import SparkSession

from proxwatch import workloads

POINTS = {
    "both_10_10": {},
    "static_queries_10": {"qry_pct": 0},
    "static_objects_10": {"obj_pct": 0},
    "k_30": {"k": 30},
}


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    workloads.point(spark, "warm-up", 0, ("shared", "rtree"), sf_dir=sf_dir)  # compiles the plans
    kinds: dict[str, dict] = {name: {} for name in ("seconds", "cpu", "pages", "bytes_read", "bytes_written")}
    for name, over in POINTS.items():
        for row in workloads.point(spark, name, 0, ("shared", "rtree"), sf_dir=sf_dir, **over):
            at = f"{name}_{row[1]}"
            for kind, value in zip(kinds, (round(row[3], 3), round(row[4], 2), row[5], row[8], row[9])):
                kinds[kind][at] = value
    total = sum(v for k, v in kinds["seconds"].items() if k.endswith("_shared"))
    print(json.dumps({"metric": "shared monitor epochs", "value": round(total, 3), "unit": "sec", "queries": kinds.pop("seconds"), **kinds, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
