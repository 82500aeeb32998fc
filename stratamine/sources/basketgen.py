"""Synthetic baskets as a data source, drawn where they are read:

    register(spark)
    spark.read.format("basketgen").option("baskets", 100_000).option("meanSet", 2).load()

Baskets are made as in ``synth.synth_baskets``. Each block of ``BLOCK`` baskets has a generator of
its own, so rows depend on the options alone, not on the number of partitions. ``draw_for`` draws a
basket for each key of a given table in the same way; there every key has a generator."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

BLOCK = 1000
DEFAULTS = {"baskets": 1000, "items": 1000, "planted": 2000, "meanSet": 2.0, "meanBasket": 5.0, "seed": 1, "partitions": 8}


class BasketReader(DataSourceReader):
    def __init__(self, options: dict):
        for name, default in DEFAULTS.items():
            value = type(default)(options.get(name, default))
            if value < 0 or (value == 0 and name not in ("baskets", "seed")):
                raise ValueError(f"{name} must be positive, not {value}")
            setattr(self, "wanted" if name == "partitions" else name, value)

    def _draws(self, stream: int) -> np.random.Generator:
        return np.random.Generator(np.random.Philox(key=[self.seed, stream]))

    def partitions(self) -> list[InputPartition]:
        blocks = math.ceil(self.baskets / BLOCK)
        cuts = np.linspace(0, blocks, min(self.wanted, max(blocks, 1)) + 1).astype(int).tolist()
        return [InputPartition(pair) for pair in zip(cuts, cuts[1:])]

    def planted_sets(self) -> list[np.ndarray]:
        """Sets of skewed items; a quarter of a set's items come from the one before."""
        draws = self._draws(0)
        out: list[np.ndarray] = []
        for size in np.maximum(1, draws.poisson(self.meanSet, self.planted)):
            members = np.floor(draws.random(size) ** 1.5 * self.items).astype(np.int64) + 1
            kept = draws.random(size) < 0.25
            if out and kept.any():
                members[kept] = draws.choice(out[-1], kept.sum())
            out.append(np.unique(members))
        return out

    def basket(self, draws: np.random.Generator, sets: list[np.ndarray]) -> np.ndarray:
        size = max(1, draws.poisson(self.meanBasket))
        at = np.minimum(draws.exponential(1 / 8, math.ceil(size / self.meanSet) + 2), 0.999999)
        offered = np.concatenate([sets[i] for i in (at * self.planted).astype(int)])
        _, first = np.unique(offered, return_index=True)
        return offered[np.sort(first)][:size]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        sets = self.planted_sets()
        for block in range(*partition.value):
            draws = self._draws(block + 1)
            tids, items = [], []
            for tid in range(block * BLOCK, min((block + 1) * BLOCK, self.baskets)):
                basket = self.basket(draws, sets)
                tids.append(np.full(len(basket), tid))
                items.append(basket)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x), pa.int64()) for x in (tids, items)], ["tid", "item"])


class BasketSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "basketgen"

    def schema(self) -> str:
        return "tid bigint, item bigint"

    def reader(self, schema) -> BasketReader:
        return BasketReader(self.options)


def draw_for(keys: DataFrame, **options) -> DataFrame:
    """``tid, item``: a basket for each row of ``keys``, by its first column (a long; null: none)."""
    maker = BasketReader(options)

    def draw(batches):
        sets = maker.planted_sets()
        for batch in batches:
            for at in range(0, batch.num_rows, BLOCK):
                tids = batch.column(0).slice(at, BLOCK).to_numpy(zero_copy_only=False)
                # Streams of blocks are keyed by the seed alone, those of keys by its complement.
                made = [maker.basket(np.random.Generator(np.random.Philox(key=[2**64 - 1 - maker.seed, int(t) % 2**64])), sets) for t in tids]
                items = np.concatenate([*made, np.empty(0, np.int64)])
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(tids, [len(m) for m in made]), pa.int64()), pa.array(items, pa.int64())], ["tid", "item"])

    key = F.col(keys.columns[0]).cast("long").alias("tid")
    return keys.select(key).where("tid is not null").mapInArrow(draw, "tid long, item long")


def register(spark: SparkSession) -> None:
    spark.dataSource.register(BasketSource)
