"""Taxonomies, baskets and settings of the experiments on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.codes import Layout
from ..functions.thresholds import Thresholds
from ..operators.encode import encode_baskets
from ..operators.hierarchy import numeric_levels
from ..operators.taxonomy import Taxonomy, assign_codes
from ..sources.tables import table

#: Worked example: three-level codes of one digit a level, thresholds as counts.
EXAMPLE = {
    1: (111, 121, 211, 221),
    2: (111, 211, 222, 323),
    3: (112, 122, 221, 411),
    4: (111, 121),
    5: (111, 122, 211, 221, 413),
    6: (211, 323, 524),
    7: (323, 411, 524, 713),
}
EXAMPLE_MINSUP = (4, 3, 3)

#: Settings in per cent by level: as printed, and calibrated to the given tables.
SETTINGS = {
    "w4": ("cust2y", "a", [(50, 10, 4, 2), (69, 24, 5, 2), (30, 5, "0.5", "0.2")]),
    "w5": ("order", "a", [(20, 8, 2, 1), (15, 1, "0.15", "0.05"), (40, 10, "2.5", "0.8")]),
    "w6": ("cust2y", "b", [(47, 12, 4, 2), (20, 2, "0.4", "0.2")]),
    "w7": ("order", "b", [(23, 5, 2, "0.8"), (5, "0.3", "0.1", "0.05")]),
    "w8": ("doc", "word", [(95, 90, 85), (95, 85, 80), (90, 85, 80), (85, 80, 75), (85, 80, 70), (80, 75, 70)]),
    "w9": ("geo", "geo", [(40, 5, "0.3")]),
}
SYNTH_SETTINGS = {"w4": (10, 4, (8, 5, 5, 5), [(50, 10, 4, 2)]), "w5": (5, 2, (8, 5, 5, 5), [(20, 8, 2, 1)]), "w6": (10, 4, (15, 6, 3, 4), [(50, 10, 5, 2)]), "w7": (5, 2, (15, 6, 3, 4), [(30, 15, 5, 2)]), "w8": (10, 4, (15, 6, 3, 4), [(60, 15, 5, 2), (55, 15, 5, 2), (55, 10, 5, 2), (50, 10, 5, 2), (50, 10, 5, 1), (50, 5, 2, 1)])}


def example_code(three: int) -> int:
    return Layout.even(3).code(three // 100, three // 10 % 10, three % 10)


def example(spark: SparkSession) -> tuple[DataFrame, Taxonomy]:
    """The worked example's encoded table and taxonomy."""
    rows = [(t, sorted(example_code(x) for x in items)) for t, items in EXAMPLE.items()]
    codes = sorted({c for _, items in rows for c in items})
    items = spark.createDataFrame([(c, c) for c in codes], "item bigint, code bigint")
    return spark.createDataFrame(rows, "tid bigint, items array<bigint>"), Taxonomy(("category", "content", "brand"), Layout.even(3), items)


def part_attributes(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice")
    brand = F.substring_index("p_brand", "#", -1).cast("int") - 1
    return part.select(
        F.col("p_partkey").alias("item"),
        F.split("p_name", " ")[1].alias("noun"),
        F.split("p_name", " ")[0].alias("adj"),
        F.floor(brand / 5).cast("int").alias("family"),
        (brand % 5).cast("int").alias("member"),
        F.floor((F.col("p_size") - 1) / 10).cast("int").alias("band"),
        F.floor((F.col("p_size") - 1) / 17).cast("int").alias("third"),
        F.col("p_type").alias("type"),
        F.col("p_brand").alias("brand"),
        F.col("p_size").alias("size"),
        F.col("p_retailprice").alias("price"),
    )


ADJECTIVES = ("blue", "cold", "hot", "large", "new", "old", "red", "small")


def tax_a(spark: SparkSession, sf_dir: str) -> Taxonomy:
    return assign_codes(part_attributes(spark, sf_dir), "item", ["noun", "family", "member", "band"])


def tax_b(spark: SparkSession, sf_dir: str) -> Taxonomy:
    items = part_attributes(spark, sf_dir)
    rank = F.array_position(F.array(*map(F.lit, ADJECTIVES)), F.col("adj")) - 1
    items = items.select("item", F.concat_ws(" ", "noun", F.floor(rank / 4).cast("string")).alias("kind"), "type", "third", (rank % 4).cast("int").alias("adj4"))
    return assign_codes(items, "item", ["kind", "type", "third", "adj4"])


def tax_geo(spark: SparkSession, sf_dir: str) -> Taxonomy:
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    items = table(spark, sf_dir, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    items = items.select(F.col("s_suppkey").alias("item"), F.col("n_regionkey").alias("region"), F.col("n_nationkey").alias("nation"), F.col("s_suppkey").alias("supplier"))
    return assign_codes(items, "item", ["region", "nation", "supplier"])


def event_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.get_json_object("props", "$.k").try_cast("int")
    return table(spark, sf_dir, "events").select("user_id", "ts", "event_type", k.alias("k"), (F.xxhash64("event_type", k)).alias("item"))


def tax_event(spark: SparkSession, sf_dir: str) -> Taxonomy:
    items = event_items(spark, sf_dir).select("item", "event_type", F.floor(F.col("k") / 10).cast("int").alias("decade"), "k").distinct()
    return assign_codes(items, "item", ["event_type", "decade", "k"])


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").where("lang = 'en'").select("doc_id", "text")
    words = F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]{3,}"), F.lit(0)))
    return docs.select(F.col("doc_id").alias("tid"), F.explode(words).alias("word")).select("tid", "word", F.xxhash64("word").alias("item"))


def tax_word(spark: SparkSession, sf_dir: str, nulls: str = "drop") -> Taxonomy:
    items = doc_words(spark, sf_dir).select("item", "word").distinct()
    items = items.select("item", F.substring("word", 1, 1).alias("first"), F.substring("word", 2, 1).alias("second"), F.expr("nullif(substring(word, 3), '')").alias("rest"))
    return assign_codes(items, "item", ["first", "second", "rest"], nulls)


def tax_price(spark: SparkSession, sf_dir: str) -> Taxonomy:
    bins = numeric_levels(part_attributes(spark, sf_dir), "item", "price", [4, 4, 4])
    return assign_codes(bins, "item", ["bin1", "bin2", "bin3"])


TAXONOMIES = {"a": tax_a, "b": tax_b, "geo": tax_geo, "event": tax_event, "word": tax_word, "price": tax_price}


def bk_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid"), F.col("l_partkey").alias("item"))


def bk_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid"), F.col("l_suppkey").alias("item"))


def bk_cust2y(spark: SparkSession, sf_dir: str) -> DataFrame:
    window = F.col("o_custkey") * 10_000 + F.floor(F.year("o_orderdate") / 2)
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), window.cast("long").alias("tid"))
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(orders, "l_orderkey").select("tid", F.col("l_partkey").alias("item"))


def bk_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    return event_items(spark, sf_dir).select(F.col("user_id").alias("tid"), "item")


def bk_doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return doc_words(spark, sf_dir).select("tid", "item")


BASKETS = {"order": bk_order, "geo": bk_geo, "cust2y": bk_cust2y, "user": bk_user, "doc": bk_doc}


def encoded(spark: SparkSession, sf_dir: str, baskets: str, taxonomy: str) -> tuple[DataFrame, Taxonomy]:
    tax = TAXONOMIES[taxonomy](spark, sf_dir)
    return encode_baskets(BASKETS[baskets](spark, sf_dir), tax), tax


def percent(setting, minconf=()) -> Thresholds:
    return Thresholds.percent(*setting, minconf=minconf)
