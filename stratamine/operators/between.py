"""Two-sided mining: only pairs with one item from each of two groups, at every level."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import generalise
from ..functions.thresholds import Thresholds
from .encode import lookup
from .support import under
from .taxonomy import Taxonomy, present


def mine_between(sided: DataFrame, tax: Taxonomy, thresholds: Thresholds, n: int | None = None) -> DataFrame:
    """``level, left, right, n_both, n_left, n_right, n_total`` of large pairs.

    ``sided`` is ``tid, code, is_left, is_right`` (an item may stand on both sides). Nodes of a
    side must be large and have large parents, as in one-sided mining."""
    if n is None:
        n = sided.select("tid").distinct().count()
    out, parents = None, {"left": None, "right": None}
    for level in range(1, min(thresholds.levels, tax.depth) + 1):
        low, ones, packed = thresholds.count(level, n), {}, {}
        for side in ("left", "right"):
            rows = sided.where(F.col(f"is_{side}") & present(F.col("code"), tax, level)).select("tid", generalise(F.col("code"), tax.layout.mask(level)).alias("code")).distinct()
            found = rows.groupBy("code").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= low)
            ones[side] = (found if parents[side] is None else under(found, parents[side], level, tax)).localCheckpoint()
            parents[side] = ones[side]
            packed[side] = rows.join(lookup(ones[side].select("code")), "code", "left_semi").groupBy("tid").agg(F.array_sort(F.collect_list("code")).alias(side))
        both = packed["left"].join(packed["right"], "tid").select(F.explode("left").alias("left"), "right").select("left", F.explode("right").alias("right")).where("left != right")
        both = both.groupBy("left", "right").agg(F.count(F.lit(1)).alias("n_both")).where(F.col("n_both") >= low)
        for side in ("left", "right"):
            both = both.join(ones[side].select(F.col("code").alias(side), F.col("n").alias(f"n_{side}")), side)
        both = both.select(F.lit(level).alias("level"), "left", "right", "n_both", "n_left", "n_right", F.lit(n).cast("long").alias("n_total"))
        out = both if out is None else out.unionByName(both)
    return out


def between_rules(pairs: DataFrame, thresholds: Thresholds) -> DataFrame:
    """Both directions of each pair that reach the level's confidence."""
    from .rules import confident

    one = lambda a, b: pairs.select("level", F.col(a).alias("antecedent"), F.col(b).alias("consequent"), "n_both", F.col(f"n_{a}").alias("n_ante"), "n_total")
    rules = one("left", "right").unionByName(one("right", "left"))
    return rules.where(confident(F.col("n_both"), F.col("n_ante"), thresholds, F.col("level")))
