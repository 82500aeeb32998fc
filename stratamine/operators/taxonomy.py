"""Generalised items, hierarchy codes, and ways to declare a taxonomy."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codes import Layout, generalise, pack_digits


@dataclass
class Taxonomy:
    """``items`` is (item, code). With ``nulls="drop"`` an item has no node below the end of its
    path; with ``"carry"`` its deepest node stands in at every lower level."""

    levels: tuple[str, ...]
    layout: Layout
    items: DataFrame
    paths: DataFrame | None = None
    nulls: str = "drop"

    @property
    def depth(self) -> int:
        return len(self.levels)

    def nodes(self) -> DataFrame:
        """``level, code, parent, label``."""
        source, out = self.paths, None
        for i, name in enumerate(self.levels, 1):
            label = F.col(name).cast("string") if source is not None and name in source.columns else F.lit(None).cast("string")
            rows = (source if source is not None else self.items).select(F.lit(i).alias("level"), generalise(F.col("code"), self.layout.mask(i)).alias("code"), generalise(F.col("code"), self.layout.mask(i - 1)).alias("parent"), label.alias("label"))
            rows = rows.where(present(F.col("code"), self, i)).groupBy("level", "code", "parent").agg(F.min("label").alias("label"))
            out = rows if out is None else out.unionByName(rows)
        return out


def present(code: Column, tax: Taxonomy, level: int) -> Column:
    """Whether a code has a node at the level."""
    return generalise(code, tax.layout.field(level)) != 0 if tax.nulls == "drop" else code != 0


def nodes_at(items: str, level: int, tax: Taxonomy) -> Column:
    """The distinct nodes of a level in an array of codes."""
    held = F.filter(items, lambda x: present(x, tax, level))
    return F.array_distinct(F.transform(held, lambda x: generalise(x, tax.layout.mask(level))))


def generalise_items(items: DataFrame, attrs: list[str], item_col: str) -> DataFrame:
    """One row for each combination of the attributes, with the set of member ids."""
    return items.groupBy(*attrs).agg(F.array_sort(F.collect_set(item_col)).alias("members"))


def assign_codes(items: DataFrame, item_col: str, levels: list[str], nulls: str = "drop", layout: Layout | None = None) -> Taxonomy:
    """Codes by the rank of each label among its siblings, made on the distinct paths only."""
    if nulls not in ("drop", "carry"):
        raise ValueError(f"nulls: {nulls}")
    layout = layout or Layout.even(len(levels))
    paths = items.select(*levels).distinct()
    ranked = paths
    for i, name in enumerate(levels):
        siblings = paths.select(*levels[: i + 1]).distinct().where(F.col(name).isNotNull())
        rank = F.dense_rank().over(Window.partitionBy(*levels[:i]).orderBy(name)) if i else F.dense_rank().over(Window.orderBy(name))
        siblings = siblings.withColumn(f"__d{i}", rank).withColumnsRenamed({n: f"__p_{n}" for n in levels[: i + 1]})
        same = [F.col(n).eqNullSafe(F.col(f"__p_{n}")) for n in levels[: i + 1]]
        ranked = ranked.join(siblings, same, "left").drop(*(f"__p_{n}" for n in levels[: i + 1]))
    # A path ends at its first missing label.
    digits, whole = [], F.lit(True)
    for i, name in enumerate(levels):
        whole = whole & F.col(name).isNotNull()
        digits.append(F.when(whole, F.col(f"__d{i}")).otherwise(0))
    over = [F.max(F.coalesce(d, F.lit(0))).alias(f"m{i}") for i, d in enumerate(digits)]
    fan_out = ranked.agg(*over).first()
    if any((fan_out[i] or 0) >= 1 << w for i, w in enumerate(layout.widths)):
        layout = Layout(tuple(max(1, int(fan_out[i] or 1).bit_length()) for i in range(len(levels))))
    paths = ranked.select(*levels, pack_digits(digits, layout).alias("code"))
    keyed = paths.withColumnsRenamed({n: f"__p_{n}" for n in levels})
    coded = items.join(keyed, [F.col(n).eqNullSafe(F.col(f"__p_{n}")) for n in levels]).select(F.col(item_col).alias("item"), "code").where("code != 0 and item is not null").distinct()
    return Taxonomy(tuple(levels), layout, coded, paths, nulls)


def from_edges(edges: DataFrame, items: DataFrame, item_col: str, node_col: str, max_depth: int | None = None, nulls: str = "drop") -> Taxonomy:
    """A taxonomy from (parent, child) edges; ``items`` names the node each item hangs on.

    Paths grow from the roots, a join a level, to the deepest leaf. A node with several parents, a
    cycle, and a tree deeper than ``max_depth`` (where given) are refused."""
    if edges.groupBy("child").agg(F.count_distinct("parent").alias("n")).where("n > 1").limit(1).count():
        raise ValueError("a node has two parents")
    edges = edges.select("parent", "child").distinct()
    level = edges.select(F.col("parent").alias("node")).distinct().join(edges.select(F.col("child").alias("node")), "node", "left_anti").select("node", F.array("node").alias("path"))
    every, depth = level, 1
    while True:
        level = level.join(edges, level["node"] == edges["parent"]).select(F.col("child").alias("node"), F.concat("path", F.array("child")).alias("path"))
        if not level.limit(1).count():
            break
        every, depth = every.unionByName(level), depth + 1
        if max_depth is not None and depth > max_depth:
            raise ValueError(f"the tree is deeper than {max_depth} levels")
    nodes = edges.select(F.explode(F.array("parent", "child")).alias("node")).distinct()
    if nodes.join(every.select("node"), "node", "left_anti").limit(1).count():
        raise ValueError("the edges hold a cycle")
    names = [f"level{i}" for i in range(1, depth + 1)]
    rows = items.join(every, items[node_col] == every["node"]).select(F.col(item_col).alias("item"), *(F.get("path", F.lit(i)).alias(n) for i, n in enumerate(names)))
    return assign_codes(rows, "item", names, nulls)


def chain_levels(chain: list[tuple[str, ...]]) -> list[str]:
    """Level columns of a chain of attribute sets, each of which must add to the one before.

    ``[("category",), ("category", "content")]`` is a chain; sets that drop an attribute, or a
    chain without its root, are refused."""
    if not chain or len(chain[0]) != 1:
        raise ValueError("a chain starts at one attribute")
    levels = list(chain[0])
    for before, after in zip(chain, chain[1:]):
        added = [a for a in after if a not in before]
        if not set(before) < set(after) or len(added) != 1:
            raise ValueError(f"{after} doesn't refine {before} by one attribute")
        levels += added
    return levels


def from_chain(items: DataFrame, item_col: str, chain: list[tuple[str, ...]], nulls: str = "drop") -> Taxonomy:
    return assign_codes(items, item_col, chain_levels(chain), nulls)
