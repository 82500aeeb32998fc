"""Synthetic baskets with planted itemsets, and synthetic item hierarchies.

Every draw is a hash of seed, row and number of the draw, so the rows don't depend on how they
are partitioned."""

from __future__ import annotations

import math
import random

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.codes import Layout
from ..operators.taxonomy import Taxonomy


def uniform(seed: int, *keys) -> Column:
    """In (0, 1)."""
    h = F.shiftrightunsigned(F.xxhash64(F.lit(seed), *keys), 11)
    return (h.cast("double") + 0.5) / float(1 << 53)


def poisson(mean: float, u: Column, top: int) -> Column:
    """Inverse of the distribution by a running sum over the (few) terms."""
    p, out, c = math.exp(-mean), F.lit(0), 0.0
    for k in range(top):
        c += p
        out = out + F.when(u > c, 1).otherwise(0)
        p *= mean / (k + 1)
    return out


def synth_taxonomy(spark: SparkSession, roots: int, means: tuple[float, ...], var: float = 2.0, items: int = 1000, seed: int = 1) -> Taxonomy:
    """Fan-outs are normal with the means given and variance ``var``, at least 1; top-level nodes
    are added until there are ``items`` leaves, so ``roots`` is what the means lead to.

    The tree is small and is laid out on the driver."""
    rng = random.Random(seed)
    codes: list[tuple[int, ...]] = []
    root = 0
    while len(codes) < items:
        root += 1
        level = [(root,)]
        for m in means:
            level = [(*node, i) for node in level for i in range(1, max(1, round(rng.gauss(m, math.sqrt(var)))) + 1)]
        codes += level
    layout = Layout.even(len(means) + 1)
    rows = [(i, layout.code(*c)) for i, c in enumerate(codes[:items], 1)]
    return Taxonomy(tuple(f"level{i}" for i in range(1, len(means) + 2)), layout, spark.createDataFrame(rows, "item bigint, code bigint"))


def synth_baskets(spark: SparkSession, n: int, items: int = 1000, planted: int = 2000, mean_set: float = 2, mean_basket: float = 5, seed: int = 1) -> DataFrame:
    """``tid, item``: baskets made of planted sets until their size is reached.

    Set sizes are Poisson with mean ``mean_set`` (at least 1). Sets differ in weight (exponential) and
    share some items with the set before. Basket sizes are Poisson with mean ``mean_basket``; a set
    that doesn't fit is cut short."""
    ids = spark.range(planted).withColumnRenamed("id", "set")
    size = F.greatest(F.lit(1), poisson(mean_set, uniform(seed, F.lit("size"), "set"), int(mean_set * 4 + 12)))
    ids = ids.select("set", F.explode(F.sequence(F.lit(1), size)).alias("i"))
    # A quarter of the items come from the set before.
    owner = F.when(uniform(seed, F.lit("keep"), "set", "i") < 0.25, F.greatest(F.lit(0), F.col("set") - 1)).otherwise(F.col("set"))
    drawn = F.pow(uniform(seed, F.lit("item"), owner, "i"), F.lit(1.5))
    sets = ids.select("set", (F.floor(drawn * items) + 1).cast("long").alias("item")).distinct()
    sets = sets.groupBy("set").agg(F.array_sort(F.collect_list("item")).alias("members"))

    size = F.greatest(F.lit(1), poisson(mean_basket, uniform(seed, F.lit("basket"), "tid"), int(mean_basket * 3 + 15)))
    rows = spark.range(n).withColumnRenamed("id", "tid").withColumn("size", size)
    rows = rows.select("tid", "size", F.explode(F.sequence(F.lit(1), F.ceil(F.col("size") / mean_set).cast("int") + 2)).alias("draw"))
    pick = F.floor(F.least(F.lit(0.999999), -F.log(uniform(seed, F.lit("pick"), "tid", "draw")) / 8) * planted).cast("long")
    rows = rows.select("tid", "size", "draw", pick.alias("set")).join(F.broadcast(sets), "set")
    rows = rows.select("tid", "size", "draw", F.posexplode("members").alias("at", "item"))
    first = rows.groupBy("tid", "size", "item").agg(F.min(F.struct("draw", "at")).alias("o"))
    packed = first.groupBy("tid", "size").agg(F.array_sort(F.collect_list(F.struct("o", "item"))).alias("all"))
    return packed.select("tid", F.explode(F.slice("all", F.lit(1), F.col("size"))).alias("x")).select("tid", "x.item")
