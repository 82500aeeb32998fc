"""Numeric hierarchies from the distribution, and adjustment of hierarchies to supports."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codes import generalise
from .taxonomy import Taxonomy, assign_codes


def numeric_levels(df: DataFrame, item_col: str, value_col: str, fanouts: list[int], method: str = "equidepth", accuracy: int = 10_000, exact: bool = False) -> DataFrame:
    """``item, bin1, bin2, …``: nested bins, each level splitting every bin of the one above.

    One quantile pass gives all cut points: the bounds of the finest level hold the coarser ones.
    The bins are found by a range join with the (bounded) list of finest bins. Values that are null,
    not a number or infinite have no place in a distribution: they neither shape the bins nor get
    one, and their items are left out."""
    df = df.where(F.col(value_col).isNotNull() & (F.abs(F.col(value_col).cast("double")) < F.lit(float("inf"))))
    n = 1
    for f in fanouts:
        n *= f
    if method == "equidepth":
        shares = F.array(*(F.lit(i / n) for i in range(1, n)))
        bounds = df.agg((F.percentile(value_col, shares) if exact else F.percentile_approx(value_col, shares, accuracy)).alias("cuts"))
    elif method == "equiwidth":
        ends = df.agg(F.min(value_col).alias("lo"), F.max(value_col).alias("hi"))
        bounds = ends.select(F.transform(F.sequence(F.lit(1), F.lit(n - 1)), lambda i: F.col("lo") + (F.col("hi") - F.col("lo")) * i / n).alias("cuts"))
    else:
        raise ValueError(f"method: {method}")
    edge = F.concat(F.array(F.lit(float("-inf"))), F.col("cuts").cast("array<double>"), F.array(F.lit(float("inf"))))
    bins = bounds.select(edge.alias("edge")).select(F.posexplode(F.slice("edge", 1, n)).alias("bin", "lo"), F.col("edge")).select("bin", "lo", F.get("edge", F.col("bin") + 1).alias("hi"))
    joined = df.join(F.broadcast(bins), (F.col(value_col) >= F.col("lo")) & (F.col(value_col) < F.col("hi")))
    cols, below = [], n
    for i, f in enumerate(fanouts, 1):
        below //= f
        cols.append(((F.floor(F.col("bin") / below) % f) + 1).cast("int").alias(f"bin{i}"))
    return joined.select(F.col(item_col).alias("item"), F.col(value_col).alias("value"), *cols)


def rebalance(nodes: DataFrame, ones: DataFrame, max_fanout: int, heavy: int) -> DataFrame:
    """``level, code, parent, n, grp``: siblings regrouped by support.

    Nodes of support ``heavy`` or more stand alone; the others of a parent are taken in code order
    and put together until a group holds ``heavy`` baskets or ``max_fanout`` nodes' worth."""
    n = nodes.join(ones.select("level", "code", "n"), ["level", "code"], "left").withColumn("n", F.coalesce("n", F.lit(0)).cast("long"))
    light = Window.partitionBy("level", "parent").orderBy("code").rowsBetween(Window.unboundedPreceding, -1)
    small = F.when(F.col("n") < heavy, F.col("n")).otherwise(0)
    ranked = n.withColumn("before", F.coalesce(F.sum(small).over(light), F.lit(0))).withColumn("seen", F.coalesce(F.sum(F.when(F.col("n") < heavy, 1).otherwise(0)).over(light), F.lit(0)))
    group = F.greatest(F.floor(F.col("before") / heavy), F.floor(F.col("seen") / max_fanout)).cast("long")
    return ranked.select("level", "code", "parent", "n", F.when(F.col("n") >= heavy, F.concat(F.lit("own:"), F.col("code").cast("string"))).otherwise(F.concat(F.lit("grp:"), group.cast("string"))).alias("grp"))


def rebalanced(tax: Taxonomy, groups: DataFrame, level: int) -> Taxonomy:
    """The taxonomy with the groups of ``rebalance`` as a level of their own above ``level``, ready to
    be mined. Items whose node is in no group are left out."""
    node = generalise(F.col("code"), tax.layout.mask(level))
    up = generalise(F.col("code"), tax.layout.mask(level - 1))
    named = groups.where(F.col("level") == level).select(F.col("code").alias("node"), "grp")
    items = tax.items.select("item", "code", node.alias("node"), up.alias("up")).join(named, "node")
    keep = [generalise(F.col("code"), tax.layout.mask(i)).alias(f"l{i}") for i in range(1, tax.depth + 1)]
    items = items.select("item", *keep, "grp")
    names = [*(f"l{i}" for i in range(1, level)), "grp", *(f"l{i}" for i in range(level, tax.depth + 1))]
    return assign_codes(items, "item", names)
