"""Baskets, supports and re-mining over streams of (user, item, time) events."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.codes import generalise
from ..functions.thresholds import Thresholds
from ..operators.taxonomy import Taxonomy


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1, time: str = "ts") -> DataFrame:
    """A stream of event files, one trigger each. The source watches folders, so a single file is
    named to it by a filter on its folder. Times without a zone become instants."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    if at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).isFile():
        folder, _, name = path.rpartition("/")
        rows = reader.option("pathGlobFilter", name).parquet(folder)
    else:
        rows = reader.parquet(path)
    return rows.withColumn(time, F.col(time).cast("timestamp"))


def tumbling_baskets(events: DataFrame, width: str = "1 day", late: str = "1 hour", time: str = "ts", user: str = "user_id", item: str = "item") -> DataFrame:
    """A user's items by window; later events than the watermark allows are dropped."""
    rows = events.withWatermark(time, late) if events.isStreaming else events
    return rows.groupBy(F.window(time, width).alias("w"), F.col(user).alias("user")).agg(F.array_sort(F.collect_set(item)).alias("items")).select(F.col("w.start").alias("start"), "user", "items")


def sliding_baskets(events: DataFrame, width: str = "1 day", step: str = "6 hours", late: str = "1 hour", time: str = "ts", user: str = "user_id", item: str = "item") -> DataFrame:
    rows = events.withWatermark(time, late) if events.isStreaming else events
    return rows.groupBy(F.window(time, width, step).alias("w"), F.col(user).alias("user")).agg(F.array_sort(F.collect_set(item)).alias("items")).select(F.col("w.start").alias("start"), "user", "items")


def session_baskets(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour", time: str = "ts", user: str = "user_id", item: str = "item") -> DataFrame:
    rows = events.withWatermark(time, late) if events.isStreaming else events
    return rows.groupBy(F.session_window(time, gap).alias("w"), F.col(user).alias("user")).agg(F.array_sort(F.collect_set(item)).alias("items")).select(F.col("w.start").alias("start"), "user", "items")


def running_supports(coded: DataFrame, tax: Taxonomy, code: str = "code", tid: str = "tid") -> DataFrame:
    """``level, code, n`` of every node so far: distinct (basket, node) rows, then counts (update mode).

    Deduplication holds state for each basket and node; bound it by a watermark where one is set."""
    nodes = F.array(*(F.struct(F.lit(i).alias("level"), generalise(F.col(code), tax.layout.mask(i)).alias("code")) for i in range(1, tax.depth + 1)))
    rows = coded.select(F.col(tid).alias("tid"), F.explode(nodes).alias("x")).select("tid", "x.*")
    return rows.dropDuplicates(["tid", "level", "code"]).groupBy("level", "code").agg(F.count(F.lit(1)).alias("n"))


def drop_repeats(events: DataFrame, keys: list[str], late: str = "1 hour", time: str = "ts") -> DataFrame:
    """Repeated (basket, item) events within the watermark's reach."""
    return events.withWatermark(time, late).dropDuplicatesWithinWatermark(keys) if events.isStreaming else events.dropDuplicates(keys)


def remine_each(baskets: DataFrame, tax: Taxonomy, thresholds: Thresholds, sink: Callable[[DataFrame, int], None], keep: int = 7):
    """Mines the last ``keep`` micro-batches of packed baskets (``tid, items``) at each trigger."""
    from ..plans.schedules import mine

    held: list[DataFrame] = []

    def each(batch: DataFrame, number: int) -> None:
        held.append(batch.select("tid", "items").persist())
        while len(held) > keep:
            held.pop(0).unpersist()
        rows = held[0]
        for h in held[1:]:
            rows = rows.unionByName(h)
        if rows.limit(1).count():
            sink(mine(rows.groupBy("tid").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items")), tax, thresholds).itemsets, number)

    return baskets.writeStream.foreachBatch(each)


def decayed_supports(coded: DataFrame, half_life_days: float, time: str = "ts", code: str = "code") -> DataFrame:
    """``code, weight, at``: occurrences weighted by age, kept in arbitrary state by node."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def update(key, frames, state):
        weight, at = state.get if state.exists else (0.0, None)
        for f in frames:
            for t in sorted(f[time].astype("int64") / 86_400e9):
                at_new = t if at is None else max(at, t)
                old = weight * 0.5 ** ((at_new - at) / half_life_days) if at is not None else 0.0
                weight, at = old + 0.5 ** ((at_new - t) / half_life_days), at_new
        state.update((weight, at))
        yield pd.DataFrame({"code": [key[0]], "weight": [weight], "at": [at]})

    rows = coded.select(F.col(code).alias("code"), F.col(time).cast("timestamp_ntz").alias(time))
    return rows.groupBy("code").applyInPandasWithState(update, "code long, weight double, at double", "weight double, at double", "update", GroupStateTimeout.NoTimeout)
