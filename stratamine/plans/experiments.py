"""The performance study on generated baskets: databases and item trees of the reference's sizes, its
settings, any number of baskets, every schedule, and the measures of each run."""

from __future__ import annotations

import time
from collections.abc import Iterable, Iterator

from pyspark.sql import DataFrame, SparkSession

from ..operators.encode import encode_baskets
from ..operators.taxonomy import Taxonomy
from ..sources.synth import synth_baskets, synth_taxonomy
from . import workloads as W
from .schedules import SCHEDULES, MiningResult, mine


def generated(spark: SparkSession, name: str, n: int) -> tuple[DataFrame, Taxonomy]:
    """Encoded baskets and taxonomy of a workload."""
    mean_basket, mean_set, (roots, *fan_outs), _ = W.SYNTH_SETTINGS[name]
    tax = synth_taxonomy(spark, roots, tuple(fan_outs))
    return encode_baskets(synth_baskets(spark, n, mean_set=mean_set, mean_basket=mean_basket), tax), tax


def measures(result: MiningResult) -> dict:
    """What a run read and offered. A candidate of k items is counted as k codes of eight bytes."""
    rows = result.ledger.rows
    tables = sorted(result.ledger.sizes)
    return {
        "scans": {t: result.ledger.scans(t, productive=False) for t in tables},
        "table_items": {t: result.ledger.sizes[t][1] for t in tables},
        "candidates": sum(r[8] for r in rows),
        "candidate_bytes": max((8 * r[3] * r[8] for r in rows), default=0),
        "large": sum(result.cells().values()),
    }


def runs(spark: SparkSession, names: Iterable[str], sizes: Iterable[int], schedules: Iterable[str] = SCHEDULES) -> Iterator[dict]:
    """One row a workload, setting, number of baskets and schedule. The encoded table is cached
    before the clock starts."""
    for name in names:
        for n in sizes:
            baskets, tax = generated(spark, name, n)
            baskets = baskets.persist()
            baskets.count()
            for setting in W.SYNTH_SETTINGS[name][3]:
                for schedule in schedules:
                    began = time.time()
                    result = mine(baskets, tax, W.percent(setting), schedule)
                    took = time.time() - began
                    yield {"workload": name, "setting": setting, "n": n, "schedule": schedule, "seconds": round(took, 2)} | measures(result)
                    result.release()
            baskets.unpersist()


def ranks(rows: Iterable[dict]) -> dict[tuple, list[str]]:
    """Schedules from fastest to slowest, by workload, setting and number of baskets."""
    by: dict[tuple, list] = {}
    for r in rows:
        by.setdefault((r["workload"], r["setting"], r["n"]), []).append((r["seconds"], r["schedule"]))
    return {key: [s for _, s in sorted(found)] for key, found in by.items()}


def slope(rows: Iterable[dict]) -> dict[tuple, float]:
    """Seconds at the largest number of baskets over those at the smallest, as a power of the
    numbers' ratio: 1 is linear."""
    import math

    by: dict[tuple, list] = {}
    for r in rows:
        by.setdefault((r["workload"], r["setting"], r["schedule"]), []).append((r["n"], r["seconds"]))
    ends = {key: (min(found), max(found)) for key, found in by.items() if len({n for n, _ in found}) > 1}
    return {key: round(math.log(b[1] / a[1]) / math.log(b[0] / a[0]), 2) for key, (a, b) in ends.items()}
