"""Headline queries at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``; prints one JSON line.

``python bench.py --experiments w4,w5 20000,100000`` runs the performance study on generated baskets
instead: a JSON line a run, then the ranks of the schedules and the growth of their times."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.driver.memory", "12g")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def headline(spark: SparkSession) -> dict:
    """The calibrated settings on the given tables, every schedule."""
    from stratamine.plans import workloads as W
    from stratamine.plans.schedules import SCHEDULES, mine

    took: dict[str, float] = {}
    for name, (baskets, tax, settings) in {k: W.SETTINGS[k] for k in ("w4", "w5", "w6", "w7")}.items():
        rows, taxonomy = W.encoded(spark, SF_DIR, baskets, tax)
        rows = rows.persist()
        rows.count()
        for schedule in SCHEDULES:
            began = time.time()
            result = mine(rows, taxonomy, W.percent(settings[1]), schedule)
            result.itemsets.count()
            took[f"{name}_{schedule}"] = round(time.time() - began, 3)
            result.release()
        rows.unpersist()
    ranks = {w: sorted(SCHEDULES, key=lambda s: took[f"{w}_{s}"]) for w in ("w4", "w5", "w6", "w7")}
    return {"metric": "mining, all schedules", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF_DIR.rpartition("sf")[2], "ranks": ranks}


def experiments(spark: SparkSession, names: list[str], sizes: list[int]) -> None:
    from stratamine.plans.experiments import ranks, runs, slope

    rows = []
    for row in runs(spark, names, sizes):
        rows.append(row)
        print(json.dumps(row), flush=True)
    for key, order in ranks(rows).items():
        print("rank", *key, ":", " < ".join(order))
    for key, power in slope(rows).items():
        print("seconds grow as the number of baskets to the power", power, *key)


if __name__ == "__main__":
    if sys.argv[1:2] == ["--experiments"]:
        experiments(session(), sys.argv[2].split(","), [int(n) for n in sys.argv[3].split(",")])
    else:
        print(json.dumps(headline(session())))
