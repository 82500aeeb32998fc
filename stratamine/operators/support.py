"""Support counting: large nodes of a level, and candidates by several strategies."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.codes import generalise
from .encode import among, code_list, compress, lookup
from .taxonomy import Taxonomy, nodes_at

STRATEGIES = ("enumerate", "extend", "trie", "compressed")


def node_counts(baskets: DataFrame, levels: Iterable[int], tax: Taxonomy) -> DataFrame:
    """``level, code, n`` of every node of the levels, each basket once: one scan for all levels."""
    levels = list(levels)
    kept = F.array(*(F.struct(F.lit(i).alias("level"), nodes_at("items", i, tax).alias("codes")) for i in levels))
    rows = baskets.select(F.explode(kept).alias("l")).select("l.level", F.explode("l.codes").alias("code"))
    return rows.groupBy("level", "code").agg(F.count(F.lit(1)).alias("n"))


def large_ones(baskets: DataFrame, level: int, parents: DataFrame | None, minsup_n: int, tax: Taxonomy) -> DataFrame:
    """``level, code, n`` of the large nodes of a level whose parents are large."""
    found = node_counts(baskets, [level], tax).where(F.col("n") >= minsup_n)
    return found if parents is None else under(found, parents, level, tax)


def under(ones: DataFrame, parents: DataFrame, level: int, tax: Taxonomy) -> DataFrame:
    """Nodes whose parents are among ``parents``."""
    up = parents.select(F.col("code").alias("parent"))
    return ones.join(up, generalise(F.col("code"), tax.layout.mask(level - 1)) == F.col("parent"), "left_semi")


def low_by_level(minsup_n: dict[int, int]) -> Column:
    """The least count of each row's level."""
    low = F.lit(None).cast("long")
    for i, m in minsup_n.items():
        low = F.when(F.col("level") == i, F.lit(m).cast("long")).otherwise(low)
    return low


def large_counts(baskets: DataFrame, levels: Iterable[int], minsup_n: dict[int, int], tax: Taxonomy) -> DataFrame:
    """``level, code, n`` of every node of the levels that reaches its level's count: one scan."""
    return node_counts(baskets, levels, tax).where(F.col("n") >= low_by_level(minsup_n))


def without_orphans(counts: DataFrame, levels: Iterable[int], tax: Taxonomy, above: DataFrame | None = None) -> DataFrame:
    """Nodes under large parents, from the top down; ``counts`` is a small, settled table."""
    out = None
    for i in levels:
        mine = counts.where(F.col("level") == i)
        above = mine if above is None else under(mine, above, i, tax)
        out = above if out is None else out.unionByName(above)
    return out


def level_rows(baskets: DataFrame, codes: dict[int, list[int] | DataFrame], tax: Taxonomy) -> DataFrame:
    """``level, tid, items, w``: each basket's large nodes by level, sorted; two or more.

    Made within the row, so every count reads the table it is given and writes none. Levels whose
    codes are a table (too many to test in the row) are joined and regrouped."""
    near = {i: c for i, c in codes.items() if isinstance(c, list)}
    out = None
    if near:
        kept = []
        for i, listed in near.items():
            there = f"(y & {tax.layout.field(i)}L) <> 0" if tax.nulls == "drop" else "y <> 0"
            nodes = f"transform(filter(items, y -> {there}), y -> y & {tax.layout.mask(i)}L)"
            kept.append(F.struct(F.lit(i).alias("level"), F.expr(f"filter({nodes}, x -> {among(listed)})").alias("nodes")))
        rows = baskets.select("tid", F.explode(F.array(*kept)).alias("l")) if len(kept) > 1 else baskets.select("tid", kept[0].alias("l"))
        out = rows.select(F.col("l.level").alias("level"), "tid", F.array_sort(F.array_distinct("l.nodes")).alias("items"))
    for i, table in codes.items():
        if i not in near:
            rows = baskets.select("tid", F.explode(nodes_at("items", i, tax)).alias("code")).join(lookup(table.select("code")), "code", "left_semi")
            rows = rows.groupBy("tid").agg(F.array_sort(F.collect_list("code")).alias("items")).select(F.lit(i).alias("level"), "tid", "items")
            out = rows if out is None else out.unionByName(rows)
    return out.where(F.size("items") > 1).select("level", "tid", "items", F.lit(1).cast("long").alias("w"))


#: Items of a basket whose pairs one row may stand for; longer baskets are cut into blocks.
LONG = 500


def pairs_of(rows: DataFrame, longest: int) -> DataFrame:
    """``level, itemset, w`` of the pairs of each row. Where a basket is longer than ``LONG``, blocks of
    its items meet block by block, as rows of their own that are dealt to other tasks."""
    if longest > LONG:
        block = lambda i: F.slice("items", i * LONG + 1, F.lit(LONG))
        last = F.floor((F.size("items") - 1) / LONG).cast("int")
        meet = F.flatten(F.transform(F.sequence(F.lit(0), last), lambda i: F.transform(F.sequence(i, last), lambda j: F.struct(i.alias("i"), j.alias("j")))))
        rows = rows.select("level", "w", "items", F.explode(meet).alias("m"))
        rows = rows.select("level", "w", block(F.col("m.i")).alias("one"), block(F.col("m.j")).alias("other"), (F.col("m.i") == F.col("m.j")).alias("same"))
        rows = rows.repartition(F.xxhash64("one", "other"))
        rows = rows.select("level", "w", "other", "same", F.explode("one").alias("x")).select("level", "w", "x", "same", F.explode("other").alias("y")).where("x < y")
        return rows.select("level", F.array("x", "y").alias("itemset"), "w")
    rows = rows.select("level", "w", "items", F.posexplode("items").alias("at", "x"))
    rows = rows.select("level", "w", "x", F.explode(F.slice("items", F.col("at") + 2, F.size("items"))).alias("y"))
    return rows.select("level", F.array("x", "y").alias("itemset"), "w")


def _subsets(rows: DataFrame, k: int, known: dict[int, DataFrame], sizes: dict[int, int]) -> DataFrame:
    """``level, itemset, w`` of k-subsets of each row, grown item by item; sets of a size in
    ``known`` must be among those."""
    grown = rows.select("level", "w", F.posexplode("items").alias("at", "x"), "items")
    grown = grown.select("level", "w", F.array("x").alias("itemset"), F.slice("items", F.col("at") + 2, F.size("items")).alias("rest"))
    for size in range(2, k + 1):
        grown = grown.select("level", "w", "itemset", "rest", F.posexplode("rest").alias("at", "x"))
        tail = F.slice("rest", F.col("at") + 2, F.size("rest")) if size < k else F.array().cast("array<bigint>")
        grown = grown.select("level", "w", F.concat("itemset", F.array("x")).alias("itemset"), tail.alias("rest"))
        if size in known:
            grown = grown.join(lookup(known[size].select("level", "itemset"), sizes.get(size)), ["level", "itemset"], "left_semi")
    return grown.select("level", "itemset", "w")


def _trie_counter(k: int, listed):
    """Counts the candidates (a broadcast list) in Arrow batches by walking a prefix tree along each
    sorted basket."""
    import pyarrow as pa

    def run(batches):
        from collections import Counter

        found: Counter = Counter()
        tree: dict = {}
        for level, items in listed.value:
            node = tree.setdefault(level, {})
            for x in items:
                node = node.setdefault(x, {})

        def walk(node, items, at, sofar, level, w):
            if len(sofar) == k:
                found[level, sofar] += w
                return
            if len(node) < len(items) - at:
                for x, below in node.items():
                    if x in place and place[x] >= at:
                        walk(below, items, place[x] + 1, (*sofar, x), level, w)
            else:
                for i in range(at, len(items) - (k - len(sofar)) + 1):
                    below = node.get(items[i])
                    if below is not None:
                        walk(below, items, i + 1, (*sofar, items[i]), level, w)

        for batch in batches:
            for level, items, w in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                if level in tree and len(items) >= k:
                    place = {x: i for i, x in enumerate(items)}
                    walk(tree[level], items, 0, (), level, w)
        if found:
            yield pa.RecordBatch.from_pydict({"level": pa.array([key[0] for key in found], pa.int32()), "itemset": pa.array([list(key[1]) for key in found], pa.list_(pa.int64())), "w": pa.array(found.values(), pa.int64())})

    return run


TRIE_CANDIDATES = 500_000


def count_support(rows: DataFrame, k: int, cand: DataFrame | None, strategy: str, known: dict[int, DataFrame], sizes: dict[int, int], longest: int = 0) -> DataFrame:
    """``level, itemset, n`` of the candidates of size ``k`` in ``level_rows``.

    For k = 2 the candidates are all pairs of large nodes, which ``level_rows`` already hold, so
    none need be listed. ``known`` has the large sets of smaller sizes, ``sizes`` the numbers;
    ``longest`` is the size of the longest basket."""
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy: {strategy}")
    if k > 2 and cand is not None:
        # Only items of candidates matter; where they are few the others go within the row.
        codes = code_list(cand.select(F.explode("itemset").alias("code")).distinct())
        if codes is not None:
            rows = rows.withColumn("items", F.expr(f"filter(items, x -> {among(codes)})")).where(F.size("items") >= k)
    if strategy in ("compressed", "trie"):
        # A walk along a tree costs far more than a shuffle of its basket, and is the same for equal ones.
        rows = compress(rows)
    if strategy == "trie" and cand is not None and sizes.get(k, 0) <= TRIE_CANDIDATES:
        listed = [(r["level"], tuple(r["itemset"])) for r in cand.select("level", "itemset").toLocalIterator()]
        listed = rows.sparkSession.sparkContext.broadcast(listed)
        rows = rows.select("level", "items", "w").mapInArrow(_trie_counter(k, listed), "level int, itemset array<bigint>, w long")
    elif k == 2:
        rows = pairs_of(rows, longest)
    else:
        steps = dict(known) if strategy != "enumerate" else {}
        if cand is not None:
            steps[k] = cand
        rows = _subsets(rows, k, {s: d for s, d in steps.items() if 2 <= s <= k}, sizes)
    return rows.groupBy("level", "itemset").agg(F.sum("w").alias("n"))
