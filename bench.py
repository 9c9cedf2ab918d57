"""Headline queries and experiment workloads; prints one JSON line.

    BENCH_SF_DIR (default /root/testdata/sf0.1), BENCH_CPUS (default 4)
    python bench.py [--workloads [W1 W2 ...]]   the second form prints the experiment tables instead
"""

from __future__ import annotations

import json
import os
import sys

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")


def session():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", str(2 * int(CPUS))).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


def main() -> None:
    from blockgraph.plans.workloads import DEFAULTS, headline, run_workload

    spark = session()
    if "--workloads" in sys.argv:
        for wid in [a for a in sys.argv if a in DEFAULTS] or DEFAULTS:
            for row in run_workload(wid, spark, SF_DIR):
                print(json.dumps(row), flush=True)
        return
    times: dict[str, float] = {}
    extra: dict[str, dict] = {}
    for name, f in headline().items():
        extra[name] = f(spark, SF_DIR)
        times[name] = extra[name]["total_s"]  # supersteps alone; building and partitioning are in the counters
        spark.catalog.clearCache()
    print(json.dumps({"metric": "total headline seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "counters": extra, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
