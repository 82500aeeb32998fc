"""Queries return the whole job, not a part that is cheap to check."""

import datetime
from itertools import combinations
from types import SimpleNamespace

from pyspark.sql import functions as F

from stratamine.functions.codes import pattern
from stratamine.queries import core, operators


def test_asof_has_every_event(spark, tmp_path):
    start = datetime.datetime(2024, 1, 1)
    rows = [(i, user, start + datetime.timedelta(minutes=7 * i % 50), "purchase" if i % 3 == 0 else "view") for i, user in enumerate([1, 19, 20, 21, 500, None] * 8)]
    spark.createDataFrame(rows, "event_id long, user_id long, ts timestamp, event_type string").write.parquet(f"{tmp_path}/events.parquet")
    want = {}
    for i, user, ts, _ in rows:
        before = [(t, j) for j, u, t, kind in rows if u is not None and u == user and kind == "purchase" and (t, j) <= (ts, i)]
        want[i] = max(before)[1] if before else None
    got = operators.QUERIES["q_asof"](spark, str(tmp_path)).collect()
    assert len(got) == len(rows) and {r["event_id"]: r["last_purchase"] for r in got} == want


def test_sets_and_rules_of_every_size(spark, monkeypatch):
    baskets = [{1, 2, 3, 4}, {1, 2, 3}, {1, 2, 3, 4}, {2, 4}, {1, 5}, {5}]
    sets = {c: n for k in range(1, 5) for c in combinations(range(1, 6), k) if (n := sum(b >= set(c) for b in baskets))}
    found = spark.createDataFrame([(1, len(c), list(c), n, len(baskets)) for c, n in sets.items()], "level int, k int, itemset array<bigint>, n long, n_total long")
    result = SimpleNamespace(itemsets=found, named=lambda: found.select(F.col("level").alias("lvl"), "k", pattern(F.col("itemset")).alias("pattern"), "n"))
    for module in (core, operators):
        monkeypatch.setattr(module, "_mined", lambda *a, **b: result)
    name = lambda c: "|".join(map(str, c))
    assert {(r["pattern"], r["n"]) for r in operators.QUERIES["q_all_large"](spark, "").collect()} == {(name(c), n) for c, n in sets.items()}
    want = set()
    for c, n in sets.items():
        for a in (a for k in range(1, len(c)) for a in combinations(c, k)):
            if 100 * n >= 40 * sets[a]:
                want.add((name(a), name([x for x in c if x not in a]), n, sets[a]))
    got = [tuple(r)[1:] for r in core.QUERIES["q_rules_a"](spark, "").collect()]
    assert len(got) == len(want) and set(got) == want
