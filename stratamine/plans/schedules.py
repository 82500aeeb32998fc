"""The four schedules of level-by-level mining, and the choice among them.

All give the same itemsets. They differ in which filtered tables they write and in how many
levels they serve per scan:

* ``refine_once``: one level at a time on one table filtered by the large nodes of level 1;
* ``raw_wide``: all levels at once on the unfiltered table;
* ``refine_each``: one level at a time, each on a table filtered by that level;
* ``refine_once_wide``: level 1, then all others at once, on the table filtered by level 1.

Every pass reads the schedule's own table, generalises and restricts it within the row, and writes
nothing; rows read are observed in the jobs themselves and kept in the ledger. What reaches the
driver are counts, thresholds, and tables of results of up to ``LOCAL_ROWS`` rows, which come back
as local relations to cut their lineage; larger ones stay distributed."""

from __future__ import annotations

import hashlib
from collections import Counter
from dataclasses import dataclass, field

from py4j.protocol import Py4JJavaError
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..functions.codes import pattern
from ..functions.thresholds import Thresholds
from ..operators.candidates import candidates
from ..operators.encode import IN_ROW, filter_baskets
from ..operators.support import count_support, large_counts, large_ones, level_rows, low_by_level, node_counts, without_orphans
from ..operators.taxonomy import Taxonomy
from .ledger import PassLedger

SCHEDULES = ("refine_once", "raw_wide", "refine_each", "refine_once_wide")
ITEMSETS = "level int, k int, itemset array<bigint>, n bigint, n_total bigint, minsup_n bigint"
#: Upper shares of surviving item occurrences that count as a strong filter (first, later levels).
STRONG_FIRST, STRONG_LATER = 0.85, 0.5
COMPRESS_NODES = 12


@dataclass
class MiningResult:
    itemsets: DataFrame
    ledger: PassLedger
    tax: Taxonomy
    n_total: int
    thresholds: Thresholds
    held: list[DataFrame] = field(default_factory=list)

    def cells(self) -> dict[tuple[int, int], int]:
        return {(r["level"], r["k"]): r["count"] for r in self.itemsets.groupBy("level", "k").count().collect()}

    def named(self) -> DataFrame:
        """``lvl, k, pattern, n``."""
        return self.itemsets.select(F.col("level").alias("lvl"), "k", pattern(F.col("itemset")).alias("pattern"), "n")

    def save(self, path: str) -> None:
        """Partitioned by level, so that reading one level reads no other."""
        self.itemsets.write.partitionBy("level").mode("overwrite").parquet(path)

    def release(self) -> None:
        for df in self.held:
            df.unpersist()


#: Tables up to this many rows are kept as local relations, which cuts their lineage; larger ones
#: stay distributed and persisted.
LOCAL_ROWS = 200_000


class _Run:
    def __init__(self, baskets, tax, thresholds, schedule, counting, max_k, max_candidates, run_dir=None):
        self.tax, self.thresholds, self.counting, self.max_k, self.max_candidates = tax, thresholds, counting, max_k, max_candidates
        self.ledger, self.held, self.parts = PassLedger(schedule), [], []
        self.tables: list[DataFrame] = []
        self.depth = min(thresholds.levels, tax.depth)
        self.watched: list[Observation] = []
        self.made: list[tuple[str, Observation, DataFrame]] = []
        self.longest = 0
        self.raw = self.table("T1", baskets)
        self.raw.count()
        self.sized()
        self.n = self.ledger.sizes["T1"][0]
        self.minsup = {i: thresholds.count(i, self.n) for i in range(1, self.depth + 1)}
        self.ones: dict[int, DataFrame] = {}
        self.n_ones: dict[int, int] = {}
        setting = repr((self.n, sorted(self.minsup.items()), tax.levels, tax.layout, tax.nulls))
        self.run_dir = run_dir and f"{run_dir}/{hashlib.md5(setting.encode()).hexdigest()}"

    def hold(self, df: DataFrame) -> DataFrame:
        self.held.append(df.persist(StorageLevel.MEMORY_AND_DISK))
        return df

    def scan(self, df: DataFrame) -> DataFrame:
        """``df``, its rows observed by the next job."""
        if not self.n:
            return df
        self.watched.append(Observation())
        return df.observe(self.watched[-1], F.count(F.lit(1)).alias("rows"))

    def rows_read(self) -> int | None:
        """What the last jobs read; None where Spark reported an empty observation, as it does if a
        job's result is empty."""
        try:
            return sum(o.get["rows"] for o in self.watched)
        except Py4JJavaError:
            return None
        finally:
            self.watched.clear()

    def table(self, name: str, df: DataFrame) -> DataFrame:
        """A table that the next job writes while it reads another; ``sized`` notes its size then."""
        seen = Observation()
        made = self.hold(df.select("tid", "items").observe(seen, *self.sizes_of()))
        self.made.append((name, seen, made))
        self.tables.append(made)
        return made

    @staticmethod
    def sizes_of() -> tuple[Column, ...]:
        size = F.size("items")
        return F.count(F.lit(1)).alias("rows"), F.sum(size).alias("items"), F.max(size).alias("longest")

    def sized(self) -> None:
        for name, seen, made in self.made:
            try:
                got = seen.get
            except Py4JJavaError:
                # Where a job's result is empty, Spark cuts the table from its final plan, and the
                # observation with it. The table is held by then: it is counted as it lies.
                got = made.agg(*self.sizes_of()).first()
            self.ledger.sizes[name] = got["rows"], got["items"] or 0
            self.longest = max(self.longest, got["longest"] or 0)
        self.made.clear()

    def settle(self, df: DataFrame) -> tuple[DataFrame, Counter]:
        """A result table computed once, and its rows by level."""
        held = df.persist(StorageLevel.MEMORY_AND_DISK)
        levels = Counter({r["level"]: r["count"] for r in held.groupBy("level").count().collect()})
        if sum(levels.values()) > LOCAL_ROWS:
            self.held.append(held)
            return held, levels
        local = df.sparkSession.createDataFrame(held.toArrow(), df.schema)
        held.unpersist()
        return local, levels

    def cell(self, name: str, df: DataFrame) -> tuple[DataFrame, Counter]:
        """As ``settle``, kept in the run's folder; a cell that an earlier run finished is read back."""
        if self.run_dir is None:
            return self.settle(df)
        spark, path = df.sparkSession, f"{self.run_dir}/{name}"
        done = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
        if done.getFileSystem(spark._jsc.hadoopConfiguration()).exists(done):
            self.watched.clear()
        else:
            df.write.mode("overwrite").parquet(path)
        return self.settle(spark.read.schema(df.schema).parquet(path))

    def found(self, df: DataFrame, k: int) -> None:
        low = low_by_level(self.minsup)
        self.parts.append(df.select(F.col("level").cast("int").alias("level"), F.lit(k).alias("k"), "itemset", F.col("n").cast("long").alias("n"), F.lit(self.n).cast("long").alias("n_total"), low.alias("minsup_n")))

    def set_ones(self, ones: DataFrame, levels) -> int:
        ones, counts = self.settle(ones)
        for i in levels:
            self.ones[i], self.n_ones[i] = ones.where(F.col("level") == i), counts.get(i, 0)
        self.found(ones.select("level", F.array("code").alias("itemset"), "n"), 1)
        return sum(counts.get(i, 0) for i in levels)

    def first(self, df: DataFrame, level: int) -> int:
        """Large nodes of one level."""
        return self.set_ones(large_ones(df, level, self.ones.get(level - 1), self.minsup[level], self.tax), [level])

    def first_all(self, df: DataFrame, levels: list[int]) -> int:
        """Large nodes of several levels from one scan; orphans go on the settled table."""
        counts, _ = self.settle(large_counts(df, levels, self.minsup, self.tax))
        return self.set_ones(without_orphans(counts, levels, self.tax, self.ones.get(levels[0] - 1)), levels)

    def sets(self, table: str, df: DataFrame, levels: list[int]) -> None:
        """Large sets of two and more items of the levels, one scan for each size."""
        levels = [i for i in levels if self.n_ones.get(i, 0) > 1]
        if not levels or (self.max_k or 2) < 2:
            return
        codes = {i: [r["code"] for r in self.ones[i].collect()] if self.n_ones[i] <= IN_ROW else self.ones[i] for i in levels}
        few = max(self.n_ones[i] for i in levels) <= COMPRESS_NODES
        counting = ("compressed" if few else "extend") if self.counting == "auto" else self.counting
        known: dict[int, DataFrame] = {}
        sizes: dict[int, int] = {}
        k = 2
        while self.max_k is None or k <= self.max_k:
            if k == 2:
                cand, offered = None, sum(self.n_ones[i] * (self.n_ones[i] - 1) // 2 for i in levels)
                if counting == "trie" and offered <= self.max_candidates:
                    ones = self.ones[levels[0]]
                    for i in levels[1:]:
                        ones = ones.unionByName(self.ones[i])
                    cand, _ = self.settle(candidates(ones.select("level", F.array("code").alias("itemset")), 2))
            else:
                cand, offered = self.settle(candidates(known[k - 1], k))
                offered = sum(offered.values())
                if offered > self.max_candidates:
                    raise ValueError(f"{offered} candidates of {k} items at levels {levels}: raise the thresholds or max_candidates")
            if not offered:
                break
            self.ledger.start()
            rows = level_rows(self.scan(df), codes, self.tax)
            counted = count_support(rows, k, cand, counting, known, sizes | {k: offered}, self.longest).where(F.col("n") >= low_by_level(self.minsup))
            large, got = self.cell(f"levels={'-'.join(map(str, levels))}/k={k}", counted)
            got = sum(got.values())
            self.ledger.add(table, levels[0] if len(levels) == 1 else 0, k, "sets", offered, got, self.rows_read())
            if not got:
                break
            self.found(large, k)
            known[k], sizes[k] = large, got
            k += 1

    def result(self) -> MiningResult:
        out = self.parts[0]
        for p in self.parts[1:]:
            out = out.unionByName(p)
        return MiningResult(out, self.ledger, self.tax, self.n, self.thresholds, self.held)


def _nodes(run: _Run, table: str, df: DataFrame, level: int) -> int:
    run.ledger.start()
    got = run.first(run.scan(df), level)
    run.ledger.add(table, level, 1, "nodes", 0, got, run.rows_read())
    return got


def _refine_once(run: _Run) -> None:
    if not _nodes(run, "T1", run.raw, 1):
        return
    run.ledger.start()
    t2 = run.table("T2", filter_baskets(run.scan(run.raw), run.ones[1], 1, run.tax))
    t2.count()
    run.sized()
    run.ledger.add("T1", 1, 0, "filter", 0, run.n_ones[1], run.rows_read())
    run.sets("T2", t2, [1])
    for level in range(2, run.depth + 1):
        if not _nodes(run, "T2", t2, level):
            return
        run.sets("T2", t2, [level])


def _raw_wide(run: _Run) -> None:
    levels = list(range(1, run.depth + 1))
    run.ledger.start()
    got = run.first_all(run.scan(run.raw), levels)
    run.ledger.add("T1", 0, 1, "nodes", 0, got, run.rows_read())
    if got:
        run.sets("T1", run.raw, levels)


def _refine_each(run: _Run) -> None:
    if not _nodes(run, "T1", run.raw, 1):
        return
    table = run.raw
    for level in range(1, run.depth + 1):
        # One job reads the table, writes the next one and counts its nodes.
        name, below = f"T{level}", f"T{level + 1}"
        run.ledger.start()
        table = run.table(below, filter_baskets(run.scan(table), run.ones[level], level, run.tax))
        got = run.first(table, level + 1) if level < run.depth else table.count()
        run.sized()
        run.ledger.add(name, level + 1 if level < run.depth else level, int(level < run.depth), "filter+nodes" if level < run.depth else "filter", 0, max(got, run.n_ones[level]), run.rows_read())
        run.sets(below, table, [level])
        if not got:
            return


def _refine_once_wide(run: _Run) -> None:
    if not _nodes(run, "T1", run.raw, 1):
        return
    rest = list(range(2, run.depth + 1))
    run.ledger.start()
    t2 = run.table("T2", filter_baskets(run.scan(run.raw), run.ones[1], 1, run.tax))
    got = run.first_all(t2, rest) if rest else t2.count()
    run.sized()
    run.ledger.add("T1", 0, 1, "filter+nodes", 0, max(got, run.n_ones[1]), run.rows_read())
    run.sets("T2", t2, [1, *rest])


_PLANS = {"refine_once": _refine_once, "raw_wide": _raw_wide, "refine_each": _refine_each, "refine_once_wide": _refine_once_wide}


def profile(baskets: DataFrame, tax: Taxonomy, thresholds: Thresholds, n: int | None = None) -> dict[int, float]:
    """By level, the share of item occurrences that survive its filter: one scan."""
    n = baskets.count() if n is None else n
    levels = range(1, min(thresholds.levels, tax.depth) + 1)
    counts = node_counts(baskets, levels, tax)
    low = low_by_level({i: thresholds.count(i, n) for i in levels})
    rows = counts.groupBy("level").agg(F.sum(F.when(F.col("n") >= low, F.col("n")).otherwise(0)).alias("kept"), F.sum("n").alias("all")).collect()
    return {r["level"]: r["kept"] / r["all"] for r in rows}


def choose_schedule(survival: dict[int, float]) -> str:
    """From the strength of the filters: strong everywhere, refine each; strong at first only,
    refine once (wide if the later ones keep nearly all); weak at first, don't refine."""
    if not survival or survival.get(1, 1.0) > STRONG_FIRST:
        return "raw_wide"
    later = [r for level, r in survival.items() if level > 1]
    if later and max(later) <= STRONG_LATER:
        return "refine_each"
    return "refine_once" if later and min(later) < STRONG_FIRST else "refine_once_wide"


def mine(baskets: DataFrame, tax: Taxonomy, thresholds: Thresholds, schedule: str = "auto", counting: str = "auto", max_k: int | None = None, max_candidates: int = 10_000_000, run_dir: str | None = None) -> MiningResult:
    """Large itemsets of every level, under large parents. ``baskets`` is a packed table of codes.

    Sets of every size are found unless ``max_k`` bounds it. ``max_candidates`` bounds the listed
    candidates (from three items on) and raises an error that names the level.

    With ``run_dir``, a shared folder of this input's own, the sets of each size are written there
    once counted; a later run on the same baskets and thresholds reads them instead of counting, and
    its ledger shows no rows read for them."""
    run = _Run(baskets, tax, thresholds, schedule, counting, max_k, max_candidates, run_dir)
    if schedule == "auto":
        run.ledger.start()
        survival = profile(run.scan(run.raw), tax, thresholds, run.n)
        run.ledger.schedule = schedule = choose_schedule(survival)
        run.ledger.add("T1", 0, 0, "profile", 0, 0, run.rows_read())
    _PLANS[schedule](run)
    for held in run.tables:  # the passes are over, and what they found is settled
        held.unpersist()
    return run.result()
