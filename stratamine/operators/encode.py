"""Task-relevant selection, encoding of baskets, filtered and compressed tables.

A packed table is ``tid, items``: the distinct codes of a basket, sorted. The shuffle on ``tid``
that packs it is the only one on transactions; later steps regroup by ``tid`` on a partitioning
that is already there."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.codes import generalise
from .taxonomy import Taxonomy, present

#: Rows up to which a lookup side is broadcast; larger ones are joined by shuffle.
BROADCAST_ROWS = 1_000_000
#: Codes up to which membership is tested within the row; more are joined.
IN_ROW = 5_000


def lookup(df: DataFrame, rows: int | None = None) -> DataFrame:
    """Marks a lookup side for broadcast if its size, counted here unless given, allows it."""
    return F.broadcast(df) if (df.count() if rows is None else rows) <= BROADCAST_ROWS else df


def select_task(tx: DataFrame, items: DataFrame, on: str, where: Column | str | None = None, base: str = "relevant", tid: str = "tid") -> DataFrame:
    """Rows of ``tx`` whose item satisfies ``where``. ``base="all"`` keeps baskets without such
    items as (tid, null) rows, so that they count among all baskets."""
    wanted = items if where is None else items.where(where)
    if base == "relevant":
        return tx.join(wanted, on, "inner")
    if base != "all":
        raise ValueError(f"base: {base}")
    found = tx.join(wanted.withColumn("__in", F.lit(True)), on, "left").withColumn(on, F.when(F.col("__in"), F.col(on))).drop("__in")
    return found.where(F.col(on).isNotNull()).unionByName(found.select(tid).distinct().join(found.where(F.col(on).isNotNull()).select(tid).distinct(), tid, "left_anti").withColumn(on, F.lit(None).cast(found.schema[on].dataType)), allowMissingColumns=True)


def pack(long: DataFrame, item: str = "item") -> DataFrame:
    return long.where(F.col(item).isNotNull()).groupBy("tid").agg(F.array_sort(F.collect_set(item)).alias("items"))


def unpack(packed: DataFrame) -> DataFrame:
    return packed.select("tid", F.explode("items").alias("item"))


def encode_baskets(tx: DataFrame, tax: Taxonomy, form: str = "packed") -> DataFrame:
    """Codes instead of items; items without a code go, repeats in a basket collapse."""
    coded = tx.select("tid", "item").join(lookup(tax.items), "item").select("tid", "code")
    if form == "long":
        return coded.distinct().select("tid", F.col("code").alias("item"))
    return coded.groupBy("tid").agg(F.array_sort(F.collect_set("code")).alias("items"))


def code_list(codes: DataFrame) -> list[int] | None:
    """The codes of a lookup side that is small enough to be tested within the row, else None."""
    rows = codes.select("code").limit(IN_ROW + 1).collect()
    return [r["code"] for r in rows] if len(rows) <= IN_ROW else None


def among(codes: list[int]) -> str:
    """The test that a lambda's ``x`` is one of the codes: a hash set in the plan."""
    return f"x in ({', '.join(f'{c}L' for c in codes)})" if codes else "false"


def filter_baskets(baskets: DataFrame, large: DataFrame, level: int, tax: Taxonomy) -> DataFrame:
    """Keeps items whose node at ``level`` is in ``large`` (column ``code``), drops emptied baskets.

    Few codes are tested within the row, which neither moves nor regroups it; more are joined."""
    codes = code_list(large)
    if codes is not None:
        test = among(codes).replace("x in", f"(x & {tax.layout.mask(level)}L) in")
        kept = F.filter(F.expr(f"filter(items, x -> {test})"), lambda x: present(x, tax, level))
        return baskets.select("tid", kept.alias("items")).where(F.size("items") > 0)
    rows = baskets.select("tid", F.explode("items").alias("item"))
    node = generalise(F.col("item"), tax.layout.mask(level))
    rows = rows.where(present(F.col("item"), tax, level)).join(lookup(large.select("code")), node == F.col("code"), "left_semi")
    return rows.groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items"))


def truncate_baskets(baskets: DataFrame, ones: DataFrame, level: int, tax: Taxonomy) -> DataFrame:
    """Cuts each item back to its deepest node of level ``level`` or above that is large, so
    that level-crossing sets keep their higher members; items without a large root go."""
    rows = baskets.select("tid", F.explode("items").alias("item"))
    large = lookup(ones.where(F.col("level") <= level).select("code"))
    kept = F.array(*(generalise(F.col("item"), tax.layout.mask(i)) for i in range(level, 0, -1)))
    rows = rows.select("tid", "item", F.posexplode(kept).alias("up", "node")).join(large, F.col("node") == F.col("code"), "left_semi")
    rows = rows.groupBy("tid", "item").agg(F.min_by("node", "up").alias("node"), F.min("up").alias("up"))
    # An item whose node of the level itself is large stays whole for the levels below.
    whole = F.when(F.col("up") == 0, F.col("item")).otherwise(F.col("node"))
    return rows.groupBy("tid").agg(F.array_sort(F.collect_set(whole)).alias("items"))


def compress(level_rows: DataFrame) -> DataFrame:
    """Equal baskets of a level as one row with their number ``w``."""
    return level_rows.groupBy("level", "items").agg(F.sum("w").alias("w"))
