"""Where baskets come from and where results go."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def query(spark: SparkSession, sql: str, **views: DataFrame) -> DataFrame:
    """Baskets from a query over the given frames and the session's tables."""
    return spark.sql(sql, **views)


def baskets(spark: SparkSession, path: str, fmt: str, tid: str = "tid", item: str = "item") -> DataFrame:
    """Long baskets from CSV, JSON, ORC, Parquet or tab-separated text, by a schema given here."""
    schema = f"`{tid}` bigint, `{item}` bigint"
    if fmt == "text":
        parts = F.split("value", "\t")
        rows = spark.read.text(path).select(F.try_element_at(parts, F.lit(1)).try_cast("bigint").alias("tid"), F.try_element_at(parts, F.lit(2)).try_cast("bigint").alias("item"))
        return rows.where("tid is not null")
    reader = spark.read.schema(schema)
    return reader.format(fmt).load(path).select(F.col(tid).alias("tid"), F.col(item).alias("item"))


def basket_lines(spark: SparkSession, path: str, sep: str = " ") -> DataFrame:
    """One line a basket: ``tid`` from the line's bytes and place, items between separators."""
    rows = spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), "value")
    items = F.transform(F.split("value", sep), lambda x: x.try_cast("bigint"))
    return rows.select("tid", F.array_sort(F.array_distinct(F.filter(items, lambda x: x.isNotNull()))).alias("items")).where(F.size("items") > 0)


def save_baskets(packed: DataFrame, path: str) -> None:
    """An encoded table, sorted by tid within its files."""
    packed.sortWithinPartitions("tid").write.mode("overwrite").parquet(path)


def save_rules(rules: DataFrame, path: str) -> None:
    rules.write.partitionBy("level").mode("overwrite").parquet(path)
