"""Streams against their batch definition: late events, sliding windows, repeats, re-mining, decay."""

from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from stratamine.functions.thresholds import Thresholds
from stratamine.plans import workloads as W
from stratamine.plans.schedules import mine
from stratamine.streaming import baskets as streams

START = datetime(2024, 1, 1)
SCHEMA = "user_id bigint, item bigint, ts timestamp"


def at(hours: float) -> datetime:
    return START + timedelta(hours=hours)


def events(spark, folder, *files):
    """A stream that reads one of the files given a trigger, in order."""
    for i, rows in enumerate(files):
        spark.createDataFrame(rows, SCHEMA).coalesce(1).write.parquet(f"{folder}/in{i}")
    order = [f"{folder}/in{i}" for i in range(len(files))]

    def feed(build, mode, name):
        """Runs the query over a folder that gains one file a run."""
        target = f"{folder}/{name}"
        rows = []
        for source in order:
            spark.read.parquet(source).coalesce(1).write.mode("append").parquet(target)
            q = build(streams.read_events(spark, target)).writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/{name}-state")
            q = q.foreachBatch(lambda df, _: rows.extend(df.collect())).trigger(availableNow=True).start()
            q.awaitTermination()
        return rows

    return feed


def test_late_events_are_dropped_beyond_the_watermark(spark, tmp_path):
    feed = events(spark, str(tmp_path), [(1, 1, at(1)), (1, 2, at(50))], [(1, 3, at(2)), (1, 4, at(49.5))], [(1, 5, at(100))])
    rows = feed(streams.tumbling_baskets, "append", "late")
    found = {r["start"]: r["items"] for r in rows}
    assert found[at(0)] == [1]  # item 3 is 47 hours late
    assert found[at(48)] == [2, 4]  # item 4 is half an hour late


def test_sliding_windows_equal_the_batch(spark, tmp_path):
    rows = [(u, i, at(5 * i + u)) for u in (1, 2) for i in range(6)]
    feed = events(spark, str(tmp_path), rows[:7], rows[7:])
    last = {(r["start"], r["user"]): r["items"] for r in feed(lambda e: streams.sliding_baskets(e, late="5 days"), "update", "sliding")}
    batch = streams.sliding_baskets(spark.createDataFrame(rows, SCHEMA)).collect()
    assert last == {(r["start"], r["user"]): r["items"] for r in batch}
    # Every event lies in width / step = 4 windows.
    assert sum(len(items) for items in last.values()) == 4 * len(rows)


def test_repeats_are_dropped_across_triggers(spark, tmp_path):
    feed = events(spark, str(tmp_path), [(1, 1, at(0)), (1, 1, at(0.1)), (1, 2, at(0.2))], [(1, 1, at(0.3)), (2, 1, at(0.4))])
    rows = feed(lambda e: streams.drop_repeats(e, ["user_id", "item"]), "append", "repeats")
    assert sorted((r["user_id"], r["item"]) for r in rows) == [(1, 1), (1, 2), (2, 1)]


def test_decayed_supports(spark, tmp_path):
    feed = events(spark, str(tmp_path), [(1, 7, at(0)), (1, 8, at(0))], [(1, 7, at(48))])
    rows = feed(lambda e: streams.decayed_supports(e, half_life_days=1, code="item"), "update", "decay")
    last = {r["code"]: r["weight"] for r in rows}
    assert last[7] == pytest.approx(1 + 0.25) and last[8] == pytest.approx(1)


def test_remining_keeps_the_last_batches(spark, tmp_path):
    baskets, tax = W.example(spark)
    thresholds = Thresholds((2, 2, 2), ())
    rows = sorted(baskets.collect(), key=lambda r: r["tid"])
    halves = rows[: len(rows) // 2], rows[len(rows) // 2 :]
    results = []
    for i, half in enumerate(halves):
        spark.createDataFrame(list(half), baskets.schema).coalesce(1).write.parquet(f"{tmp_path}/part{i}")
    for keep in (1, 2):
        found = {}
        folder = f"{tmp_path}/in-{keep}"
        for i in range(len(halves)):
            spark.read.parquet(f"{tmp_path}/part{i}").coalesce(1).write.mode("append").parquet(folder)
        stream = spark.readStream.schema(baskets.schema).option("maxFilesPerTrigger", 1).parquet(folder)
        sink = lambda df, n, found=found: found.update({n: {(r["level"], tuple(r["itemset"])): r["n"] for r in df.collect()}})
        q = streams.remine_each(stream, tax, thresholds, sink, keep=keep).option("checkpointLocation", f"{tmp_path}/state-{keep}").trigger(availableNow=True).start()
        q.awaitTermination()
        results.append(found[max(found)])
    whole = mine(baskets, tax, thresholds).itemsets.select("level", "itemset", "n").collect()
    assert results[1] == {(r["level"], tuple(r["itemset"])): r["n"] for r in whole}
    assert results[0] != results[1]
    assert len(rows) == baskets.select(F.count_distinct("tid")).first()[0]
