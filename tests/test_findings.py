"""Inputs that once failed or gave other results than the queries' SQL."""

import datetime

import pytest

from stratamine.functions.thresholds import Thresholds
from stratamine.operators import crossing, rules
from stratamine.operators.support import count_support
from stratamine.plans import workloads as W
from stratamine.plans.schedules import SCHEDULES, mine
from stratamine.queries import core, operators
from stratamine.sources import basketgen
from stratamine.streaming import baskets as streams


@pytest.mark.parametrize("schedule", SCHEDULES)
def test_nothing_large_below_the_first_level(spark, schedule):
    baskets, tax = W.example(spark)
    result = mine(baskets, tax, Thresholds((4, 7, 7)), schedule)
    assert result.cells() == {(1, 1): 2, (1, 2): 1}
    # Every table has its size, though the jobs that wrote it had an empty result.
    assert result.ledger.sizes["T1"] == (7, 26) and all(n for n, _ in result.ledger.sizes.values())


@pytest.mark.parametrize("schedule", ("refine_each", "refine_once_wide"))
def test_nothing_large_at_the_last_level_only(spark, schedule):
    baskets, tax = W.example(spark)
    thresholds = lambda last: Thresholds((4, 3, last))
    result, whole = (mine(baskets, tax, thresholds(last), schedule) for last in (7, 3))
    assert result.cells() == {cell: n for cell, n in whole.cells().items() if cell[0] < 3}
    # The table of a pass that found nothing is counted as it lies.
    assert all(result.ledger.sizes[name] == whole.ledger.sizes[name] for name in result.ledger.sizes) and len(result.ledger.sizes) > 1


def test_pivot_counts_empty_levels_as_zero(spark, monkeypatch):
    baskets, tax = W.example(spark)
    result = mine(baskets, tax, Thresholds((4, 7, 7)))
    monkeypatch.setattr(operators, "_mined", lambda *a, **b: result)
    assert [r.asDict() for r in operators.QUERIES["q_pivot_levels"](spark, "").collect()] == [{"k": 1, "lv1": 2, "lv2": 0, "lv3": 0}]


def test_stream_results_lie_in_files(spark, tmp_path):
    day = lambda d: datetime.datetime(2024, 1, d)
    rows = [(1, 1, day(1), "view"), (2, 1, day(1), "view"), (3, 2, day(2), "view"), (4, 1, day(3), "buy")]
    path = f"{tmp_path}/events.parquet"
    spark.createDataFrame(rows, "event_id long, user_id long, ts timestamp, event_type string").coalesce(1).write.parquet(path)
    read = lambda: streams.read_events(spark, path)
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    once = operators._run(spark, read().dropDuplicates(["user_id", "event_type"]))
    baskets = operators._run(spark, streams.tumbling_baskets(read(), item="event_type"), "complete")
    assert once.inputFiles() and baskets.inputFiles()  # a table in the driver's memory has none
    assert {(r["user_id"], r["event_type"]) for r in once.collect()} == {(1, "view"), (2, "view"), (1, "buy")} and once.count() == 3
    assert sorted((r["user"], r["start"].day, r["items"]) for r in baskets.collect()) == [(1, 1, ["view"]), (1, 3, ["buy"]), (2, 2, ["view"])]
    assert spark.conf.get(key) == before
    none = operators._run(spark, read().where("user_id > 9").dropDuplicates(["user_id"]))
    assert none.count() == 0


def test_crossing_plans_do_not_grow_with_the_sizes(spark):
    baskets, tax = W.example(spark)
    thresholds = Thresholds(W.EXAMPLE_MINSUP)
    found = crossing.mine_crossing(mine(baskets, tax, thresholds), baskets)
    made = rules.derive_crossing_rules(found, None, tax, thresholds, baskets)
    plan = lambda df: df._jdf.queryExecution().analyzed().toString()
    assert "Join" not in plan(found) and plan(made).count("LogicalRDD") < 30
    assert made.count() > 0


def test_every_query_mines_for_itself(spark, monkeypatch):
    calls = []
    monkeypatch.setattr(core, "mine", lambda *a, **b: calls.append(a) or mine(*a, **b))
    monkeypatch.setattr(W, "encoded", lambda *a: W.example(spark))
    for level, large in ((1, 5), (1, 5), (2, 7)):
        got = core.QUERIES[f"q_l1_a_lv{level}"](spark, "").count()
        assert got == large
    assert len(calls) == 3


def test_equal_baskets_walk_the_tree_once(spark):
    rows = spark.createDataFrame([(1, i, [1, 2, 3], 1) for i in range(5)] + [(1, 9, [1, 3], 2)], "level int, tid long, items array<bigint>, w long")
    cand = spark.createDataFrame([(1, [1, 2]), (1, [1, 3])], "level int, itemset array<bigint>")
    counted = count_support(rows, 2, cand, "trie", {}, {2: 2})
    plan = counted._jdf.queryExecution().analyzed().toString()
    assert plan.rindex("Aggregate") > plan.index("MapInArrow")  # baskets are merged below the walk
    assert {(tuple(r["itemset"]), r["n"]) for r in counted.collect()} == {((1, 2), 5), ((1, 3), 7)}


def test_generated_baskets_follow_the_given_orders(spark, tmp_path):
    spark.createDataFrame([(7 * i,) for i in range(400)] + [(None,)], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame([(i,) for i in range(1, 501)], "p_partkey long").write.parquet(f"{tmp_path}/part.parquet")
    rows = [tuple(r) for r in operators.QUERIES["q_basketgen"](spark, str(tmp_path)).collect()]
    assert {t for t, _ in rows} == {7 * i for i in range(400)} and len(set(rows)) == len(rows)
    assert all(1 <= i <= 500 for _, i in rows) and 8 < len(rows) / 400 < 12
    keys = spark.range(0, 400).selectExpr("id * 7 as k")
    again = basketgen.draw_for(keys.repartition(3), items=500, meanSet=4, meanBasket=10)
    assert sorted(map(tuple, again.collect())) == sorted(rows)
