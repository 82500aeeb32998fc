"""Worked example, pass counts, variant equality, brute force and edge cases."""

import random
from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from stratamine.functions.codes import Layout
from stratamine.functions.thresholds import Thresholds
from stratamine.operators import baselines, crossing, rules
from stratamine.operators.encode import encode_baskets, filter_baskets, truncate_baskets
from stratamine.operators.taxonomy import Taxonomy, assign_codes, chain_levels, from_edges
from stratamine.plans import workloads as W
from stratamine.plans.query import mine_sql, parse
from stratamine.plans.schedules import SCHEDULES, choose_schedule, mine
from stratamine.plans.session import MiningSession

CELLS = {(1, 1): 2, (1, 2): 1, (2, 1): 4, (2, 2): 5, (2, 3): 2, (3, 1): 3, (3, 2): 1}
SCANS = {"refine_once": {"T1": 2, "T2": 6}, "raw_wide": {"T1": 3}, "refine_each": {"T1": 2, "T2": 2, "T3": 3, "T4": 1}, "refine_once_wide": {"T1": 2, "T2": 2}}


def sets(result):
    return {(r["level"], tuple(r["itemset"])): r["n"] for r in result.itemsets.collect()}


@pytest.mark.parametrize("schedule", SCHEDULES)
def test_worked_example(spark, schedule):
    baskets, tax = W.example(spark)
    result = mine(baskets, tax, Thresholds(W.EXAMPLE_MINSUP), schedule, "extend")
    assert result.cells() == CELLS
    assert {t: result.ledger.scans(t) for t in SCANS[schedule]} == SCANS[schedule]
    code = W.example_code
    # Recomputed: the second of these triples is missing in the printed figure.
    found = sets(result)
    assert found[2, tuple(sorted(code(x) for x in (110, 120, 220)))] == 3
    assert found[2, tuple(sorted(code(x) for x in (110, 210, 220)))] == 3
    assert found[3, (code(111), code(211))] == 3


@pytest.mark.parametrize("counting", ("enumerate", "trie", "compressed"))
def test_counting_strategies(spark, counting):
    baskets, tax = W.example(spark)
    assert mine(baskets, tax, Thresholds(W.EXAMPLE_MINSUP), "refine_once_wide", counting).cells() == CELLS


def test_crossing_example(spark):
    baskets, tax = W.example(spark)
    result = mine(baskets, tax, Thresholds(W.EXAMPLE_MINSUP), "refine_once_wide")
    found = crossing.mine_crossing(result, baskets).collect()
    count = lambda level, k: sum(r["level"] == level and r["k"] == k for r in found)
    assert (count(2, 2), count(2, 3), count(3, 2), count(3, 3)) == (9, 4, 11, 5)
    both = {tuple(r["itemset"]): r["n"] for r in found}
    assert both[tuple(sorted((W.example_code(111), W.example_code(200))))] == 3  # printed as 4


def test_filtered_tables_keep_the_total_and_truncation_keeps_ancestors(spark):
    baskets, tax = W.example(spark)
    ones = spark.createDataFrame([(1, W.example_code(100)), (1, W.example_code(200))], "level int, code bigint")
    t2 = {r["tid"]: r["items"] for r in filter_baskets(baskets, ones, 1, tax).collect()}
    assert set(t2) == {1, 2, 3, 4, 5, 6} and W.example_code(323) not in t2[2]
    cut = truncate_baskets(baskets, ones, 2, tax)
    assert {r["tid"]: r["items"] for r in cut.collect()}[6] == [W.example_code(200)]


def test_random_baskets_against_brute_force(spark):
    rng = random.Random(5)
    lay = Layout.even(2)
    codes = [lay.code(a, b) for a in range(1, 4) for b in range(1, 4)]
    rows = [(t, sorted(rng.sample(codes, rng.randint(1, 6)))) for t in range(60)]
    baskets = spark.createDataFrame(rows, "tid bigint, items array<bigint>")
    tax = Taxonomy(("x", "y"), lay, spark.createDataFrame([(c, c) for c in codes], "item bigint, code bigint"))
    low = Thresholds((30, 9))
    found = sets(mine(baskets, tax, low, "refine_each"))
    top = {c for lv, (c, *rest) in found if lv == 1 and not rest}
    for k in (2, 3):
        brute = {tuple(r["itemset"]): r["n"] for r in baselines.brute_force(baskets, 2, k, tax).collect()}
        ones = {s[0] for lv, s in found if lv == 2 and len(s) == 1}
        want = {s: n for s, n in brute.items() if n >= 9 and all(x & lay.mask(1) in top and x in ones for x in s)}
        assert {s: n for (lv, s), n in found.items() if lv == 2 and len(s) == k} == want


def test_rules_are_strong_and_meet_their_thresholds(spark):
    baskets, tax = W.example(spark)
    th = Thresholds(W.EXAMPLE_MINSUP, (Fraction(1, 2), Fraction(7, 10), Fraction(1, 2)))
    result = mine(baskets, tax, th, "refine_once")
    found = rules.derive_rules(result.itemsets, th).collect()
    assert found and all(r["confidence"] >= (0.5, 0.7, 0.5)[r["level"] - 1] for r in found)
    ones = result.itemsets.where("k = 1").select("level", F.get("itemset", F.lit(0)).alias("code"))
    assert rules.verify_strong(rules.derive_rules(result.itemsets, th), ones, tax).count() == 0


def test_edges_empty_exact_threshold_and_depth(spark):
    baskets, tax = W.example(spark)
    none = mine(baskets.where("tid < 0"), tax, Thresholds((1, 1, 1)), "refine_once")
    assert none.itemsets.count() == 0
    assert mine(baskets, tax, Thresholds((6,)), "refine_each").itemsets.count() == 0
    assert mine(baskets, tax, Thresholds((5,)), "raw_wide").cells() == {(1, 1): 2}
    assert Thresholds.percent(1).count(1, 14743) == 148
    with pytest.raises(ValueError):
        mine(baskets, tax, Thresholds(W.EXAMPLE_MINSUP), "raw_wide", max_candidates=1)
    with pytest.raises(ValueError):
        Layout((32, 32))


def test_taxonomies(spark):
    items = spark.createDataFrame([(1, "a", "x"), (2, "a", None), (3, "b", "y")], "item bigint, p string, q string")
    tx = spark.createDataFrame([(1, 1), (1, 1), (1, 2), (2, 3), (2, 9)], "tid bigint, item bigint")
    drop, carry = (assign_codes(items, "item", ["p", "q"], n) for n in ("drop", "carry"))
    assert {r["tid"]: len(r["items"]) for r in encode_baskets(tx, drop).collect()} == {1: 2, 2: 1}
    low = Thresholds((1, 1))
    assert mine(encode_baskets(tx, drop), drop, low, "raw_wide", max_k=1).cells()[2, 1] == 2
    assert mine(encode_baskets(tx, carry), carry, low, "raw_wide", max_k=1).cells()[2, 1] == 3
    edges = spark.createDataFrame([("r", "s"), ("s", "t")], "parent string, child string")
    leaves = spark.createDataFrame([(1, "t")], "item bigint, node string")
    assert from_edges(edges, leaves, "item", "node").depth == 3
    assert chain_levels([("c",), ("c", "d")]) == ["c", "d"]
    with pytest.raises(ValueError):
        chain_levels([("c",), ("d", "e")])


def test_statement(spark):
    q = parse("mine itemsets from t basket by b item i levels (x, concat(x, ',', y)) support (5%, 3) confidence (50%)")
    assert q.levels == ("x", "concat(x, ',', y)") and q.thresholds.minsup == (Fraction(1, 20), 3)
    for bad in ("MINE ITEMSETS FROM t", "MINE ITEMSETS FROM t BASKET BY b ITEM i LEVELS x SUPPORT (5%)", "MINE ITEMSETS FROM t BASKET BY b ITEM i LEVELS (x) SUPPORT (0.5)"):
        with pytest.raises(ValueError):
            parse(bad)
    t = spark.createDataFrame([(1, 1, "a"), (1, 2, "b"), (2, 1, "a"), (2, 2, "b")], "b bigint, i bigint, x string")
    assert mine_sql(spark, "MINE ITEMSETS FROM t BASKET BY b ITEM i LEVELS (x) SUPPORT (100%)", {"t": t}).cells() == {(1, 1): 2, (1, 2): 1}


def test_session_and_choice(spark):
    baskets, tax = W.example(spark)
    s = MiningSession(baskets, tax, Thresholds(W.EXAMPLE_MINSUP))
    assert s.step().count() == 3 and s.step().count() == 11
    s.set_threshold(2, 4)
    assert s.found[2].where("n < 4").count() == 0
    s.set_threshold(2, 3)
    assert s.level == 1 and s.step().count() == 11
    assert choose_schedule({1: 1.0, 2: 0.9}) == "raw_wide"
    assert choose_schedule({1: 0.5, 2: 0.3, 3: 0.2}) == "refine_each"
    assert choose_schedule({1: 0.5, 2: 0.95}) == "refine_once_wide"
    assert choose_schedule({1: 0.5, 2: 0.7}) == "refine_once"


def test_plan_reads_two_columns_and_broadcasts_codes(spark):
    tax = W.tax_a(spark, "/root/testdata/sf0.001")
    plan = encode_baskets(W.bk_order(spark, "/root/testdata/sf0.001"), tax)._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in plan and "CartesianProduct" not in plan
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint>" in plan
