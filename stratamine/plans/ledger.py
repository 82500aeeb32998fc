"""What each scan of a table was for, how much was read, and what it gave."""

from __future__ import annotations

import time
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "run_id string, schedule string, level int, k int, action string, table string, baskets_in long, items_in long, candidates long, large long, rows_read long, seconds double, productive boolean"


@dataclass
class PassLedger:
    """One row a pass; a wide pass over several levels is one row of level 0 and counts once."""

    schedule: str
    run_id: str = field(default_factory=lambda: uuid.uuid4().hex[:12])
    rows: list[tuple] = field(default_factory=list)
    sizes: dict[str, tuple[int, int]] = field(default_factory=dict)
    _began: float = field(default_factory=time.time)

    def start(self) -> None:
        self._began = time.time()

    def add(self, table: str, level: int, k: int, action: str, candidates: int, large: int, rows_read: int | None) -> None:
        """``rows_read`` is what the jobs of the pass were observed to read of the table; None if
        that was lost, in which case ``scans`` takes the pass for one read."""
        baskets, items = self.sizes.get(table, (None, None))
        self.rows.append((self.run_id, self.schedule, level, k, action, table, baskets, items, candidates, large, rows_read, time.time() - self._began, large > 0))

    def scans(self, table: str, productive: bool = True) -> int:
        """Reads of a whole table, from the rows read."""
        size = self.sizes.get(table, (0, 0))[0]
        read = sum(size if r[10] is None else r[10] for r in self.rows if r[5] == table and (r[12] or not productive))
        return round(read / size) if size else 0

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, SCHEMA)
