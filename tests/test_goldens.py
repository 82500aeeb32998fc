"""Cardinalities on the given tables, and the generator."""

import pytest
from pyspark.sql import functions as F

from stratamine.plans import workloads as W
from stratamine.plans.schedules import mine
from stratamine.sources.synth import synth_baskets, synth_taxonomy

SF = "/root/testdata/sf0.01"


@pytest.mark.parametrize(
    "baskets, tax, setting, schedule, cells",
    [
        ("order", "a", (15, 1, "0.15", "0.05"), "refine_once", {(1, 1): 8, (1, 2): 23, (2, 1): 40, (2, 2): 234, (3, 1): 200, (3, 2): 12, (4, 1): 867, (4, 2): 2}),
        ("cust2y", "b", (47, 12, 4, 2), "refine_each", {(1, 1): 10, (2, 1): 16, (3, 1): 33, (4, 1): 35}),
        ("geo", "geo", (20, 2, "0.2"), "raw_wide", {(1, 1): 5, (1, 2): 9, (1, 3): 1, (2, 1): 25, (2, 2): 122, (3, 1): 100, (3, 2): 455}),
    ],
)
def test_cells(spark, baskets, tax, setting, schedule, cells):
    rows, taxonomy = W.encoded(spark, SF, baskets, tax)
    assert mine(rows, taxonomy, W.percent(setting), schedule).cells() == cells


def test_generator(spark):
    rows = synth_baskets(spark, 3000, mean_set=2, mean_basket=5)
    again = synth_baskets(spark, 3000, mean_set=2, mean_basket=5).repartition(7)
    total = lambda df: df.agg(F.sum(F.xxhash64("tid", "item").cast("decimal(38,0)"))).first()[0]
    assert total(rows) == total(again)
    assert 4.0 < rows.groupBy("tid").count().agg(F.avg("count")).first()[0] < 6.0
    tax = synth_taxonomy(spark, 8, (5, 5, 5))
    assert tax.depth == 4 and tax.items.count() == 1000
