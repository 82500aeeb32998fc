"""Rules from itemsets, and the check that they are strong."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import generalise, own_mask, related
from ..functions.thresholds import Thresholds
from .encode import lookup
from .taxonomy import Taxonomy


def confident(n_both, n_ante, thresholds: Thresholds, level):
    """``n_both / n_ante`` reaches the level's confidence, compared in integers."""
    out = F.lit(False)
    for i in range(1, thresholds.levels + 1):
        f = thresholds.confidence(i)
        fits = n_both.cast("decimal(38,0)") * F.lit(f.denominator).cast("decimal(18,0)") >= n_ante.cast("decimal(38,0)") * F.lit(f.numerator).cast("decimal(18,0)")
        out = F.when(level == i, fits).otherwise(out)
    return out


def _splits(itemsets: DataFrame, max_consequent: int | None) -> DataFrame:
    """Every split of each set into two nonempty parts; with ``max_consequent`` only the splits of
    so small a consequent are made."""
    sets = itemsets.where(F.size("itemset") > 1).select("level", "itemset", "n", "n_total")
    if max_consequent is None:
        sets = sets.withColumn("mask", F.explode(F.expr("sequence(1L, shiftleft(1L, size(itemset)) - 2)")))
        picked = F.expr("filter(itemset, (x, i) -> (shiftright(mask, i) & 1) = 1)")
        rest = F.expr("filter(itemset, (x, i) -> (shiftright(mask, i) & 1) = 0)")
        return sets.select("level", picked.alias("antecedent"), rest.alias("consequent"), F.col("n").alias("n_both"), "n_total")
    part = sets.withColumn("places", F.explode(F.transform(F.sequence(F.lit(1), F.size("itemset")), lambda i: F.array(i))))
    every = part
    for _ in range(max_consequent - 1):
        later = F.expr("filter(sequence(1, size(itemset)), i -> i > element_at(places, -1))")
        part = part.withColumn("next", F.explode(later)).withColumn("places", F.concat("places", F.array("next"))).drop("next")
        every = every.unionByName(part)
    ante = F.expr("filter(itemset, (x, i) -> not array_contains(places, i + 1))")
    cons = F.expr("filter(itemset, (x, i) -> array_contains(places, i + 1))")
    return every.where(F.size("places") < F.size("itemset")).select("level", ante.alias("antecedent"), cons.alias("consequent"), F.col("n").alias("n_both"), "n_total")


def derive_rules(itemsets: DataFrame, thresholds: Thresholds, max_consequent: int | None = None) -> DataFrame:
    """``level, antecedent, consequent, n_both, n_ante, n_total, support, confidence, crossing``.

    The antecedent of a large set is large, so its count is found by a join on the itemset."""
    ante = itemsets.select("level", F.col("itemset").alias("antecedent"), F.col("n").alias("n_ante"))
    rules = _splits(itemsets, max_consequent).join(ante, ["level", "antecedent"])
    rules = rules.where(confident(F.col("n_both"), F.col("n_ante"), thresholds, F.col("level")))
    return rules.select("level", "antecedent", "consequent", "n_both", "n_ante", "n_total", (F.col("n_both") / F.col("n_total")).alias("support"), (F.col("n_both") / F.col("n_ante")).alias("confidence"), F.lit(False).alias("crossing"))


def _counts(wanted: DataFrame, baskets: DataFrame, tax: Taxonomy) -> DataFrame:
    """``antecedent, n_counted``: the baskets that hold each set. A basket's sets grow item by item,
    in the order of codes, and only along prefixes of wanted sets."""
    lay, wanted = tax.layout, wanted.localCheckpoint()
    longest = wanted.agg(F.max(F.size("antecedent"))).first()[0] or 0
    up = F.flatten(F.transform("items", lambda x: F.array(*(generalise(x, lay.mask(i)) for i in range(1, lay.depth + 1)))))
    nodes = baskets.select("tid", F.explode(F.array_distinct(up)).alias("x"))
    nodes = nodes.join(lookup(wanted.select(F.explode("antecedent").alias("x")).distinct()), "x", "left_semi")
    grown = nodes.groupBy("tid").agg(F.array_sort(F.collect_list("x")).alias("rest")).select(F.array().cast("array<bigint>").alias("antecedent"), "rest")
    out = wanted.limit(0).withColumn("n_counted", F.lit(0).cast("long"))
    for size in range(1, longest + 1):
        grown = grown.select("antecedent", "rest", F.posexplode("rest").alias("at", "x"))
        grown = grown.select(F.concat("antecedent", F.array("x")).alias("antecedent"), F.slice("rest", F.col("at") + 2, F.size("rest")).alias("rest"))
        begun = wanted.where(F.size("antecedent") >= size).select(F.slice("antecedent", 1, size).alias("antecedent")).distinct()
        grown = grown.join(lookup(begun), "antecedent", "left_semi")
        whole = grown.join(lookup(wanted.where(F.size("antecedent") == size)), "antecedent", "left_semi")
        out = out.unionByName(whole.groupBy("antecedent").agg(F.count(F.lit(1)).alias("n_counted")))
    return out


def derive_crossing_rules(itemsets: DataFrame, ones: DataFrame, tax: Taxonomy, thresholds: Thresholds, baskets: DataFrame, max_consequent: int | None = None) -> DataFrame:
    """Rules of level-crossing sets. Large ancestors of a set's members are admitted again (a set
    with an ancestor added holds in the same baskets); a rule whose consequent generalises an
    antecedent item is trivial and goes, as do sides that hold an item beside its own ancestor.

    Antecedents that a table lists have its count. The others, under their own level's threshold, are
    counted in the baskets."""
    lay = tax.layout
    base = itemsets.select("level", "itemset", "n", "n_total")
    up = F.filter(F.flatten(F.transform("itemset", lambda x: F.array(*(generalise(x, lay.mask(i)) for i in range(1, lay.depth))))), lambda a: ~F.array_contains("itemset", a) & (a != 0))
    more = base.withColumn("up", F.array_distinct(up)).where(F.size("up") > 0)
    more = more.select("level", "itemset", "n", "n_total", F.explode("up").alias("a"))
    more = more.select("level", F.array_sort(F.concat("itemset", F.array("a"))).alias("itemset"), "n", "n_total")
    sets = base.unionByName(more).dropDuplicates(["level", "itemset"])
    rules = _splits(sets, max_consequent)
    pure = lambda side: ~F.exists(side, lambda x: F.exists(side, lambda y: (x != y) & related(x, y, lay)))
    trivial = F.exists("consequent", lambda c: F.exists("antecedent", lambda a: a.bitwiseAND(own_mask(c, lay)) == c))
    rules = rules.where(pure("antecedent") & pure("consequent") & ~trivial)
    # Plans are cut here and in the counting, which reads the rules' antecedents once for each size.
    known = itemsets.select(F.array_sort("itemset").alias("antecedent"), F.col("n").alias("n_known")).dropDuplicates(["antecedent"])
    rules = rules.join(known, "antecedent", "left").localCheckpoint()
    counted = _counts(rules.where("n_known is null").select("antecedent").distinct(), baskets, tax)
    rules = rules.join(counted, "antecedent", "left").withColumn("n_ante", F.coalesce("n_known", "n_counted"))
    rules = rules.where(confident(F.col("n_both"), F.col("n_ante"), thresholds, F.col("level")))
    return rules.select("level", "antecedent", "consequent", "n_both", "n_ante", "n_total", (F.col("n_both") / F.col("n_total")).alias("support"), (F.col("n_both") / F.col("n_ante")).alias("confidence"), F.lit(True).alias("crossing"))


def verify_strong(rules: DataFrame, ones: DataFrame, tax: Taxonomy) -> DataFrame:
    """Rule items with an ancestor that isn't large: none for rules of a mining run."""
    lay = tax.layout
    items = rules.select("level", F.explode(F.concat("antecedent", "consequent")).alias("code")).distinct()
    up = items.select("level", "code", F.explode(F.array(*(F.struct(F.lit(i).alias("at"), generalise(F.col("code"), lay.mask(i)).alias("node")) for i in range(1, lay.depth + 1)))).alias("a"))
    up = up.select("level", "code", "a.*").where(F.col("at") < F.col("level"))
    large = ones.select(F.col("level").alias("at"), F.col("code").alias("node"))
    return up.join(large, ["at", "node"], "left_anti")
