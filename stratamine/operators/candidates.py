"""Candidate itemsets from the large sets one smaller."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def joined(prev: DataFrame, k: int) -> DataFrame:
    """``level, itemset``: pairs of (k-1)-sets of a level that agree but for their last items."""
    side = prev.select("level", F.slice("itemset", 1, k - 2).alias("head"), F.element_at("itemset", -1).alias("last"))
    other = side.select("level", "head", F.col("last").alias("more"))
    return side.join(other, ["level", "head"]).where("last < more").select("level", F.concat("head", F.array("last", "more")).alias("itemset"))


def pruned(cand: DataFrame, prev: DataFrame, k: int) -> DataFrame:
    """Candidates of which every (k-1)-subset is large."""
    part = F.transform(F.sequence(F.lit(1), F.lit(k)), lambda i: F.concat(F.slice("itemset", F.lit(1), i - 1), F.slice("itemset", i + 1, F.lit(k))))
    parts = cand.select("level", F.col("itemset").alias("whole"), F.explode(part).alias("itemset"))
    missing = parts.join(prev.select("level", "itemset"), ["level", "itemset"], "left_anti").select("level", F.col("whole").alias("itemset")).distinct()
    return cand.join(missing, ["level", "itemset"], "left_anti")


def candidates(prev: DataFrame, k: int) -> DataFrame:
    """``level, itemset`` from large (k-1)-sets ``level, itemset``; for k = 2 nothing can be pruned."""
    cand = joined(prev, k)
    return cand if k == 2 else pruned(cand, prev, k)
