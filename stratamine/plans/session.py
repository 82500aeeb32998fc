"""Progressive mining: one level at a time, with thresholds that may change in between."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import generalise
from ..functions.thresholds import Thresholds
from ..operators.taxonomy import Taxonomy
from .schedules import _Run


@dataclass
class MiningSession:
    """``step()`` mines the next level. Raising a threshold filters what is stored; lowering one
    forgets its level and those below, which the next steps mine again."""

    baskets: DataFrame
    tax: Taxonomy
    thresholds: Thresholds
    counting: str = "auto"
    max_k: int | None = None
    level: int = 0
    found: dict[int, DataFrame] = field(default_factory=dict)
    _ones: dict = field(default_factory=dict)
    _held: list = field(default_factory=list)

    def step(self) -> DataFrame:
        level = self.level + 1
        if level > min(self.thresholds.levels, self.tax.depth):
            raise StopIteration("no deeper level")
        run = _Run(self.baskets, self.tax, self.thresholds, "session", self.counting, self.max_k, 10_000_000)
        if level > 1:
            run.ones[level - 1] = self._ones[level - 1]
        run.first(run.raw, level)
        run.sets("T1", run.raw, [level])
        self._ones[level], self.level = run.ones[level], level
        self.found[level] = run.result().itemsets
        self._held += run.held
        return self.found[level]

    def set_threshold(self, level: int, value) -> None:
        n = next(iter(self.found.values())).select("n_total").first()
        old = self.thresholds
        minsup = (*old.minsup[: level - 1], value, *old.minsup[level:])
        self.thresholds = Thresholds(minsup, old.minconf)
        if level > self.level:
            return
        n = n[0] if n else self.baskets.count()
        if self.thresholds.count(level, n) < old.count(level, n):
            self.level = level - 1
            for i in [i for i in self.found if i >= level]:
                del self.found[i], self._ones[i]
            return
        low = self.thresholds.count(level, n)
        self.found[level] = self.found[level].where(F.col("n") >= low).withColumn("minsup_n", F.lit(low).cast("long"))
        self._ones[level] = self._ones[level].where(F.col("n") >= low)
        for i in range(level + 1, self.level + 1):  # sets with an item under a node that is small now go
            up = self._ones[i - 1].select(F.col("code").alias("up"))
            self._ones[i] = self._ones[i].join(up, generalise(F.col("code"), self.tax.layout.mask(i - 1)) == F.col("up"), "left_semi")
            sets = self.found[i]
            bad = sets.select("itemset", F.explode("itemset").alias("code")).join(self._ones[i].select("code"), "code", "left_anti").select("itemset").distinct()
            self.found[i] = sets.join(bad, "itemset", "left_anti").select(*sets.columns)

    def drill(self, code: int) -> DataFrame:
        """Itemsets of the deepest level mined that hold a node under ``code``."""
        depth = max(i for i, d in enumerate(self.tax.layout.digits(code), 1) if d)
        return self.found[self.level].where(F.exists("itemset", lambda x: generalise(x, self.tax.layout.mask(depth)) == code))
