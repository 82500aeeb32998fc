"""Alternative hierarchies: patterns that keep any chosen levels of a path.

Views form a lattice by the levels they keep; a plain level is the view of its prefix."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import Layout, generalise
from .encode import lookup
from .taxonomy import Taxonomy


@dataclass(frozen=True)
class View:
    name: str
    keeps: tuple[int, ...]

    def mask(self, layout: Layout) -> int:
        return layout.view(self.keeps)

    def above(self, other: "View") -> bool:
        return set(self.keeps) <= set(other.keeps)


def view_rows(baskets: DataFrame, view: View, tax: Taxonomy) -> DataFrame:
    """``tid, code`` of a view, each basket once; items without one of its levels stay out."""
    item = F.col("item")
    rows = baskets.select("tid", F.explode("items").alias("item"))
    for level in view.keeps:
        rows = rows.where(generalise(item, tax.layout.field(level)) != 0)
    return rows.select("tid", generalise(item, view.mask(tax.layout)).alias("code")).distinct()


def view_ones(baskets: DataFrame, view: View, minsup_n: int, tax: Taxonomy) -> DataFrame:
    found = view_rows(baskets, view, tax).groupBy("code").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= minsup_n)
    return found.select(F.lit(view.name).alias("view"), "code", "n")


def view_pairs(baskets: DataFrame, a: View, b: View, minsup_n: int, tax: Taxonomy) -> DataFrame:
    """``view, code_a, code_b, n``: large pairs within a view or across two; across views a pair
    that agrees on the levels both keep tells nothing new and stays out."""

    def side(view: View, name: str) -> DataFrame:
        large = view_ones(baskets, view, minsup_n, tax).select("code")
        rows = view_rows(baskets, view, tax).join(lookup(large), "code", "left_semi")
        return rows.groupBy("tid").agg(F.array_sort(F.collect_list("code")).alias(name))

    if a == b:
        rows = side(a, "items").select(F.posexplode("items").alias("at", "code_a"), "items")
        pairs = rows.select("code_a", F.explode(F.slice("items", F.col("at") + 2, F.size("items"))).alias("code_b"))
        name = a.name
    else:
        rows = side(a, "left").join(side(b, "right"), "tid")
        pairs = rows.select(F.explode("left").alias("code_a"), "right").select("code_a", F.explode("right").alias("code_b"))
        both = tax.layout.view(set(a.keeps) & set(b.keeps))
        if both:
            pairs = pairs.where(generalise(F.col("code_a"), both) != generalise(F.col("code_b"), both))
        name = f"{a.name}*{b.name}"
    found = pairs.groupBy("code_a", "code_b").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= minsup_n)
    return found.select(F.lit(name).alias("view"), "code_a", "code_b", "n")


def mine_views(baskets: DataFrame, views: list[View], minsup_n: int, tax: Taxonomy, pairs: str = "same") -> DataFrame:
    """Large pairs of each view (``same``) or of every two views (``cross``)."""
    if pairs == "same":
        todo = [(v, v) for v in views]
    elif pairs == "cross":
        todo = [(a, b) for i, a in enumerate(views) for b in views[i + 1 :]]
    else:
        raise ValueError(f"pairs: {pairs}")
    out = None
    for a, b in todo:
        df = view_pairs(baskets, a, b, minsup_n, tax)
        out = df if out is None else out.unionByName(df)
    return out
