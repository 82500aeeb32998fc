"""What the methods are compared with: mining of one level, of each level by itself, of extended
baskets, brute force, and Spark's own FP-growth."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import Layout, generalise, related
from ..functions.thresholds import Thresholds
from .encode import lookup
from .taxonomy import Taxonomy, nodes_at


def at_level(baskets: DataFrame, level: int, tax: Taxonomy) -> DataFrame:
    """Baskets of a level's nodes, as items of a one-level taxonomy."""
    return baskets.select("tid", F.array_sort(nodes_at("items", level, tax)).alias("items"))


def flat_taxonomy(baskets: DataFrame) -> Taxonomy:
    items = baskets.select(F.explode("items").alias("item")).distinct()
    return Taxonomy(("all",), Layout((63,)), items.select("item", F.col("item").alias("code")))


def mine_flat(baskets: DataFrame, level: int, minsup, tax: Taxonomy, max_k: int | None = None, counting: str = "auto"):
    """One level, one threshold, no ancestors."""
    from ..plans.schedules import mine

    rows = at_level(baskets, level, tax)
    return mine(rows, flat_taxonomy(rows), Thresholds((minsup,)), "raw_wide", counting, max_k)


def mine_levels_independently(baskets: DataFrame, thresholds: Thresholds, tax: Taxonomy, max_k: int | None = None) -> DataFrame:
    """``level, k, itemset, n`` of every level by itself: what the condition on parents leaves out
    is the difference to a multi-level run."""
    out = None
    for level in range(1, thresholds.levels + 1):
        df = mine_flat(baskets, level, thresholds.minsup[level - 1], tax, max_k).itemsets.select(F.lit(level).alias("level"), "k", "itemset", "n")
        out = df if out is None else out.unionByName(df)
    return out


def mine_extended(baskets: DataFrame, minsup, tax: Taxonomy, max_k: int | None = None) -> DataFrame:
    """All ancestors added to the baskets and one threshold for all: ``k, itemset, n``; sets with an
    item beside its own ancestor are left out."""
    from ..plans.schedules import mine

    lay = tax.layout
    nodes = F.flatten(F.transform("items", lambda x: F.array(*(generalise(x, lay.mask(i)) for i in range(1, lay.depth + 1)))))
    rows = baskets.select("tid", F.array_sort(F.array_distinct(nodes)).alias("items"))
    found = mine(rows, flat_taxonomy(rows), Thresholds((minsup,)), "raw_wide", "extend", max_k).itemsets
    mixed = F.exists("itemset", lambda x: F.exists("itemset", lambda y: (x < y) & related(x, y, lay)))
    return found.where(~mixed).select("k", "itemset", "n")


def brute_force(baskets: DataFrame, level: int, k: int, tax: Taxonomy) -> DataFrame:
    """``itemset, n`` of every k-set that occurs, by self-joins of the long table (k up to 4)."""
    long = at_level(baskets, level, tax).select("tid", F.explode("items").alias("x")).persist()
    rows = long.select("tid", F.array("x").alias("itemset"), F.col("x").alias("last"))
    for _ in range(k - 1):
        rows = rows.join(long, "tid").where("x > last").select("tid", F.concat("itemset", F.array("x")).alias("itemset"), F.col("x").alias("last"))
    return rows.groupBy("itemset").agg(F.count(F.lit(1)).alias("n"))


def mine_fpgrowth(baskets: DataFrame, level: int, minsup_n: int, tax: Taxonomy, ones: DataFrame | None = None) -> DataFrame:
    """``k, itemset, n`` by ``pyspark.ml.fpm``; with ``ones`` only sets of those nodes."""
    from pyspark.ml.fpm import FPGrowth

    rows = at_level(baskets, level, tax)
    n = rows.count()
    # The library compares with a share; half a basket less keeps rounding from mattering.
    found = FPGrowth(itemsCol="items", minSupport=(minsup_n - 0.5) / n).fit(rows).freqItemsets
    found = found.select(F.array_sort("items").alias("itemset"), F.col("freq").alias("n")).where(F.col("n") >= minsup_n)
    if ones is not None:
        bad = found.select("itemset", F.explode("itemset").alias("code")).join(lookup(ones.select("code")), "code", "left_anti").select("itemset").distinct()
        found = found.join(bad, "itemset", "left_anti")
    return found.select(F.size("itemset").alias("k"), "itemset", "n")
