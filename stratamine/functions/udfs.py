"""Functions that Spark's built-in ones don't cover, for use in SQL and aggregations."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


@F.udtf(returnType="itemset array<bigint>")
class Subsets:
    """``subsets(items, k)``: every k-subset of an array, for ``LATERAL``."""

    def eval(self, items: list, k: int):
        for c in combinations(sorted(set(items or ())), k):
            yield (list(c),)


@F.pandas_udf(DoubleType())
def basket_jaccard(a: pd.Series, b: pd.Series) -> float:
    """Share of rows with both marks among those with either."""
    a, b = a.fillna(False).astype(bool), b.fillna(False).astype(bool)
    either = (a | b).sum()
    return float((a & b).sum() / either) if either else 0.0


def register(spark: SparkSession) -> None:
    spark.udtf.register("subsets", Subsets)
    spark.udf.register("basket_jaccard", basket_jaccard)
