"""Headline runs at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "16g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from spatial_anon.operators import measures
    from spatial_anon.operators.staging import staged
    from spatial_anon.plans.workloads import solve
    from spatial_anon.sources import locations

    rows = spark.read.parquet(f"{SF_DIR}/lineitem.parquet").count()
    big = rows >= 569_120
    # The published settings where the tables are large enough, else the same shape scaled down.
    small = ("geo_orders", min(10_000, rows // 5), 200 if rows >= 40_000 else 20, 5, True, ("mono", "bichrom", "nearest"))
    large = ("geo_lineitem", 569_120 if big else rows * 9 // 10, 1000 if big else max(10, rows // 150), 20, False, ("mono", "bichrom", "nearest"))
    seconds, report = {}, []
    for name, (view, n, m, k, disjoint, methods) in (("small", small), ("large", large)):
        start = time.perf_counter()
        s = locations.sample_sets(locations.view(spark, SF_DIR, view), n, m, disjoint)
        users, sites = staged(s.users, "users"), staged(s.sites, "sites")
        seconds[f"{name}_sample"] = round(time.perf_counter() - start, 3)
        for method in methods:
            start = time.perf_counter()
            r = solve(users, sites, k, method).head()
            seconds[f"{name}_{method}"] = round(time.perf_counter() - start, 3)
            print(name, method, seconds[f"{name}_{method}"], file=sys.stderr, flush=True)
            report.append({"run": name, "method": method, "n": n, "m": m, "k": k, "ggc_pct": round(100 * r.ggc_raw / measures.DOMAIN_AREA, 4), "stages": r.stages, "cells": r.cells})
    print(json.dumps({"metric": "sum of headline method times", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(SF_DIR.rstrip("/")), "ggc": report}))
    sys.stdout.flush()
    spark.stop()


if __name__ == "__main__":
    main()
