"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

With --experiments it runs the experiment grid instead (see README) and prints one JSON line for each run.
"""

from __future__ import annotations

import json
import os
import sys
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")
QUERIES = [
    "singleton_expsup_cust_brand",
    "pair_expsup",
    "mine_tree_cust_brand",
    "mine_projected",
    "mine_relational",
    "mine_serial",
    "mine_tree_market_50",
    "mine_tree_doc_word",
    "mine_tree_user_evt",
    "verified_sample",
    "closed",
    "window_tumbling",
]


def session(cpus: str):
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .appName("bench")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g"))
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus) if cpus.isdigit() else 16))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def seconds(run) -> float:
    began = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return round(time.perf_counter() - began, 3)


def main() -> None:
    from probmine import catalog

    spark = session(CPUS)
    every = catalog.queries()
    every["singleton_expsup_user_evt"](spark, SF_DIR).count()  # starts workers and compiles
    times = {name: seconds(lambda: every[name](spark, SF_DIR)) for name in QUERIES}
    print(json.dumps({"metric": "headline_total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(SF_DIR.rstrip("/")), "cpus": CPUS}))


if __name__ == "__main__":
    if "--experiments" in sys.argv:
        from probmine import experiments

        experiments.main(session(CPUS), SF_DIR, sys.argv[sys.argv.index("--experiments") + 1 :])
    else:
        main()
