"""Level-crossing itemsets: a set of level l holds a node of level l and any large nodes of it or
of higher levels, none beside its own ancestor, at the support threshold of level l.

Items are ordered deepest level first, so the first item is always of level l. Every set that
keeps it is held to the same threshold, so growing sets by their later items loses nothing,
though a set without it may belong to a higher level with a larger threshold."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import generalise, node_level, related
from .encode import lookup
from .taxonomy import Taxonomy


def pool(ones: DataFrame, level: int) -> DataFrame:
    """Large nodes of the level and above."""
    return ones.where(F.col("level") <= level).select(F.col("level").alias("depth"), "code")


def crossing_rows(baskets: DataFrame, ones: DataFrame, level: int, tax: Taxonomy) -> DataFrame:
    """``tid, items``: each basket's nodes of the pool, deepest first."""
    up = F.array(*(generalise(F.col("item"), tax.layout.mask(i)) for i in range(1, level + 1)))
    rows = baskets.select("tid", F.explode("items").alias("item")).select("tid", F.explode(F.array_distinct(up)).alias("code"))
    rows = rows.join(lookup(pool(ones, level)), "code")
    order = F.array_sort(F.collect_set(F.struct((-F.col("depth")).alias("d"), "code")))
    return rows.groupBy("tid").agg(F.transform(order, lambda s: s["code"]).alias("items"))


def crossing_sets(baskets: DataFrame, ones: DataFrame, level: int, minsup_n: int, tax: Taxonomy, max_k: int | None = None) -> list[DataFrame]:
    """Large sets ``itemset, n`` by size from 2; items in deepest-first order. ``baskets`` must hold
    every pool node: the raw table or one filtered by level 1."""
    lay = tax.layout
    rows = crossing_rows(baskets, ones, level, tax).persist()
    out: list[DataFrame] = []
    for k in count(2) if max_k is None else range(2, max_k + 1):
        grown = rows.select("items", F.posexplode("items").alias("at", "x")).where(node_level(F.col("x"), lay) == level)
        grown = grown.select(F.array("x").alias("itemset"), F.slice("items", F.col("at") + 2, F.size("items")).alias("rest"))
        for size in range(2, k + 1):
            grown = grown.select("itemset", "rest", F.posexplode("rest").alias("at", "x")).where(~F.exists("itemset", lambda y: related(y, F.col("x"), lay)))
            grown = grown.select(F.concat("itemset", F.array("x")).alias("itemset"), F.slice("rest", F.col("at") + 2, F.size("rest")).alias("rest"))
            if size < k:
                grown = grown.join(lookup(out[size - 2].select("itemset")), "itemset", "left_semi")
            elif k > 2:  # the other of the two sets that a candidate joins
                grown = grown.withColumn("other", F.concat(F.slice("itemset", 1, k - 2), F.slice("itemset", k, 1)))
                grown = grown.join(lookup(out[-1].select(F.col("itemset").alias("other"))), "other", "left_semi")
        # Each size is joined with all smaller ones: their plans would double with every size.
        found = grown.groupBy("itemset").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= minsup_n).localCheckpoint()
        if not found.limit(1).count():
            break
        out.append(found)
    rows.unpersist()
    return out


def mine_crossing(result, baskets: DataFrame | None = None, max_k: int | None = None) -> DataFrame:
    """``level, k, itemset, n, n_total``: level-crossing sets of every level of a mining result,
    same-level sets among them. Counted on ``baskets`` (a table that keeps all nodes of the pool)."""
    ones = result.itemsets.where("k = 1").select("level", F.get("itemset", F.lit(0)).alias("code"), "n").localCheckpoint()
    parts = [result.itemsets.where("k = 1").select("level", "k", "itemset", "n")]
    present = {r["level"] for r in ones.select("level").distinct().collect()}
    for level in sorted(present):
        for k, df in enumerate(crossing_sets(baskets, ones, level, result.thresholds.count(level, result.n_total), result.tax, max_k), 2):
            parts.append(df.select(F.lit(level).alias("level"), F.lit(k).alias("k"), F.array_sort("itemset").alias("itemset"), "n"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.withColumn("n_total", F.lit(result.n_total).cast("long"))
