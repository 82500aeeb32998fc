"""Sources, sinks, hierarchies, rules, graphs and plans that the other tests don't reach."""

import json
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from stratamine.functions.codes import generalise
from stratamine.functions.thresholds import Thresholds
from stratamine.operators import between, crossing, rules, support
from stratamine.operators.encode import encode_baskets, select_task
from stratamine.operators.hierarchy import numeric_levels, rebalance, rebalanced
from stratamine.operators.support import level_rows, node_counts, pairs_of
from stratamine.operators.taxonomy import from_edges
from stratamine.plans import experiments, viz
from stratamine.plans import workloads as W
from stratamine.plans.schedules import mine
from stratamine.sources import basketgen, tables

EXAMPLE = Thresholds(W.EXAMPLE_MINSUP, (0.5, 0.7, 0.5))


def test_task_over_all_baskets(spark):
    tx = spark.createDataFrame([(1, 1), (1, 2), (2, 2), (3, 9)], "tid bigint, item bigint")
    items = spark.createDataFrame([(1, "x"), (2, "y")], "item bigint, kind string")
    assert {(r["tid"], r["item"]) for r in select_task(tx, items, "item", "kind = 'x'").collect()} == {(1, 1)}
    every = select_task(tx, items, "item", "kind = 'x'", base="all").select("tid", "item").collect()
    assert {(r["tid"], r["item"]) for r in every} == {(1, 1), (2, None), (3, None)}


def test_edges_deep_and_cyclic(spark):
    deep = spark.createDataFrame([(f"n{i}", f"n{i + 1}") for i in range(9)], "parent string, child string")
    leaf = spark.createDataFrame([(1, "n9"), (2, "n4")], "item bigint, node string")
    tax = from_edges(deep, leaf, "item", "node")
    assert tax.depth == 10 and tax.items.count() == 2
    with pytest.raises(ValueError):
        from_edges(deep, leaf, "item", "node", max_depth=8)
    with pytest.raises(ValueError):
        from_edges(spark.createDataFrame([("a", "b"), ("c", "d"), ("d", "c")], "parent string, child string"), leaf, "item", "node")


def test_numeric_hierarchy_from_the_distribution(spark):
    values = [float(i) for i in range(16)] + [None, float("nan"), float("inf")]
    df = spark.createDataFrame(list(enumerate(values)), "item int, v double")
    found = numeric_levels(df, "item", "v", [4, 4], "equidepth", exact=True)
    assert found.count() == 16
    assert {r["count"] for r in found.groupBy("bin1").count().collect()} == {4}
    skewed = spark.createDataFrame([(i, float(i * i)) for i in range(64)], "item int, v double")
    deep = [r["count"] for r in numeric_levels(skewed, "item", "v", [4], "equidepth", exact=True).groupBy("bin1").count().collect()]
    wide = [r["count"] for r in numeric_levels(skewed, "item", "v", [4], "equiwidth").groupBy("bin1").count().collect()]
    assert max(deep) - min(deep) <= 1 < max(wide) - min(wide)


def test_adjusted_hierarchy_can_be_mined(spark):
    baskets, tax = W.encoded(spark, "/root/testdata/sf0.001", "geo", "geo")
    ones = node_counts(baskets, [2], tax)
    nodes = ones.select("level", "code", generalise(F.col("code"), tax.layout.mask(1)).alias("parent"))
    new = rebalanced(tax, rebalance(nodes, ones, 3, 500), 2)
    assert new.depth == 4 and new.items.count() == tax.items.count()
    again = encode_baskets(W.bk_geo(spark, "/root/testdata/sf0.001"), new)
    one = {r["n"] for r in node_counts(baskets, [3], tax).collect()}
    assert {r["n"] for r in node_counts(again, [4], new).collect()} == one
    assert mine(again, new, Thresholds.percent(20, 5, 2, 1), max_k=2).cells()[1, 1] == 5


def test_rules_by_consequent_and_between(spark):
    baskets, tax = W.example(spark)
    sets = mine(baskets, tax, EXAMPLE, "raw_wide").itemsets
    every = rules.derive_rules(sets, EXAMPLE)
    for top in (1, 2):
        some = rules.derive_rules(sets, EXAMPLE, max_consequent=top)
        key = ["level", F.col("antecedent").cast("string"), F.col("consequent").cast("string"), "n_both", "n_ante"]
        want = every.where(F.size("consequent") <= top)
        assert some.select(*key).exceptAll(want.select(*key)).count() == 0 and some.count() == want.count()
    none = sets.where("k = 1 and level = 2").select("level", F.get("itemset", F.lit(0)).alias("code"))
    assert rules.verify_strong(every, none, tax).count() > 0  # no node of level 1 is listed
    pairs = spark.createDataFrame([(1, 5, 7, 4, 8, 5, 10)], "level int, left bigint, right bigint, n_both bigint, n_left bigint, n_right bigint, n_total bigint")
    found = between.between_rules(pairs, Thresholds((1,), (0.6,))).collect()
    assert [(r["antecedent"], r["consequent"]) for r in found] == [(7, 5)]


def test_graph(spark):
    baskets, tax = W.example(spark)
    found = rules.derive_rules(mine(baskets, tax, EXAMPLE, "raw_wide").itemsets, EXAMPLE)
    nodes, edges = viz.rule_graph(found, tax)
    assert edges.count() == found.count()
    assert {r["label"] for r in nodes.where("level = 1").collect()} == {"1.*.*", "2.*.*"}
    assert viz.to_dot(found, tax).count("->") == found.count()
    assert len(json.loads(viz.to_json(found, tax, 3))) == 3


def test_sources_and_sinks(spark, tmp_path):
    rows = spark.createDataFrame([(1, 5), (1, 6), (2, 5)], "tid bigint, item bigint")
    for fmt in ("csv", "json", "orc", "parquet"):
        rows.write.format(fmt).save(f"{tmp_path}/{fmt}")
        assert tables.baskets(spark, f"{tmp_path}/{fmt}", fmt).exceptAll(rows).count() == 0
    (tmp_path / "t.txt").write_text("1\t5\n1\t6\nx\t1\n2\t5\n")
    assert tables.baskets(spark, f"{tmp_path}/t.txt", "text").exceptAll(rows).count() == 0
    (tmp_path / "lines.txt").write_text("6 5 5\n\n7 z\n")
    assert sorted(r["items"] for r in tables.basket_lines(spark, f"{tmp_path}/lines.txt").collect()) == [[5, 6], [7]]
    packed = rows.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))
    tables.save_baskets(packed, f"{tmp_path}/packed")
    assert spark.read.parquet(f"{tmp_path}/packed").count() == 2
    baskets, tax = W.example(spark)
    result = mine(baskets, tax, EXAMPLE, "raw_wide")
    result.save(f"{tmp_path}/sets")
    assert spark.read.parquet(f"{tmp_path}/sets").where("level = 2").count() == 11
    tables.save_rules(rules.derive_rules(result.itemsets, EXAMPLE), f"{tmp_path}/rules")
    assert spark.read.parquet(f"{tmp_path}/rules").where("level = 1").count() == 2


def test_long_baskets_are_cut_into_blocks(spark, monkeypatch):
    rows = spark.createDataFrame([(1, 1, list(range(1, 9)), 2), (1, 2, [2, 5, 9], 1)], "level int, tid bigint, items array<bigint>, w bigint")
    count = lambda df: {tuple(r["itemset"]): r["n"] for r in df.groupBy("itemset").agg(F.sum("w").alias("n")).collect()}
    whole = count(pairs_of(rows, 8))
    monkeypatch.setattr(support, "LONG", 3)
    assert count(pairs_of(rows, 8)) == whole and whole[2, 5] == 3


def test_raw_schedule_reads_the_raw_table(spark):
    baskets, tax = W.example(spark)
    result = mine(baskets, tax, EXAMPLE, "raw_wide")
    assert set(result.ledger.sizes) == {"T1"} and {r[5] for r in result.ledger.rows} == {"T1"}
    plan = level_rows(baskets, {1: [W.example_code(100), W.example_code(200)]}, tax)._jdf.queryExecution().toString()
    assert "Join" not in plan and "Exchange" not in plan


def test_study_measures(spark):
    rows = list(experiments.runs(spark, ["w5"], [500, 1000], ["raw_wide", "refine_once_wide"]))
    assert len(rows) == 4 and len({r["large"] for r in rows if r["n"] == 1000}) == 1
    assert all(set(order) == {"raw_wide", "refine_once_wide"} for order in experiments.ranks(rows).values())
    assert len(experiments.slope(rows)) == 2


def test_rerun_reads_finished_cells(spark, tmp_path):
    baskets, tax = W.example(spark)
    key = ["level", F.col("itemset").cast("string").alias("itemset"), "n"]
    for schedule in ("raw_wide", "refine_each"):
        folder = f"{tmp_path}/{schedule}"
        plain, first, again = (mine(baskets, tax, EXAMPLE, schedule, run_dir=d) for d in (None, folder, folder))
        want = sorted(plain.itemsets.select(*key).collect())
        assert sorted(first.itemsets.select(*key).collect()) == want == sorted(again.itemsets.select(*key).collect())
        other = Thresholds((2, 2, 2), ())  # cells of other thresholds are not taken
        assert mine(baskets, tax, other, schedule, run_dir=folder).cells() == mine(baskets, tax, other, schedule).cells()


def test_basket_source(spark):
    basketgen.register(spark)
    read = lambda **o: spark.read.format("basketgen").options(baskets=2500, **o).load()
    rows = sorted(map(tuple, read(partitions=1).collect()))
    assert rows == sorted(map(tuple, read(partitions=3).collect())) != sorted(map(tuple, read(seed=2).collect()))
    assert len(set(rows)) == len(rows) and {t for t, _ in rows} == set(range(2500))
    assert 4 < len(rows) / 2500 < 6 and all(1 <= i <= 1000 for _, i in rows)
    assert spark.read.format("basketgen").option("baskets", 0).load().count() == 0
    with pytest.raises(Exception, match="must be positive"):
        read(meanSet=0).collect()


def test_crossing_rules_by_brute_force(spark):
    baskets, tax = W.example(spark)
    masks = [tax.layout.mask(i) for i in range(1, tax.depth + 1)]
    held = [{c & m for c in r["items"] for m in masks} for r in baskets.collect()]
    found = crossing.mine_crossing(mine(baskets, tax, EXAMPLE, "raw_wide"), baskets).persist()
    above = lambda x: {x & m for m in masks} - {x}
    sets = {(r["level"], tuple(r["itemset"])) for r in found.collect()}
    sets |= {(level, tuple(sorted((*s, a)))) for level, s in sets for x in s for a in above(x) if a not in s}
    n = lambda s: sum(b >= set(s) for b in held)
    apart = lambda s: not any(x in above(y) for x in s for y in s)
    want = set()
    for level, s in sets:
        for ante in (a for k in range(1, len(s)) for a in combinations(s, k)):
            cons = tuple(x for x in s if x not in ante)
            plain = any(c in above(a) for c in cons for a in ante)
            if apart(ante) and apart(cons) and not plain and n(s) >= EXAMPLE.confidence(level) * n(ante):
                want.add((level, ante, cons, n(s), n(ante)))
    got = rules.derive_crossing_rules(found, None, tax, EXAMPLE, baskets).collect()
    assert len(got) == len(want) and {(r["level"], tuple(r["antecedent"]), tuple(r["consequent"]), r["n_both"], r["n_ante"]) for r in got} == want
    counts = rules._counts(spark.createDataFrame([([min(b), max(b)],) for b in held], "antecedent array<bigint>").distinct(), baskets, tax)
    assert counts.count() and all(r["n_counted"] == n(r["antecedent"]) for r in counts.collect())
