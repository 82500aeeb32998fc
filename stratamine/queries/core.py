"""The registry: a query for each method, variant, baseline, measure and operator, and its SQL."""

from __future__ import annotations

from functools import partial

from pyspark.sql import SparkSession, Window
from pyspark.sql import functions as F

from ..functions.codes import generalise, pattern
from ..functions.thresholds import Thresholds
from ..operators import baselines, between, crossing, rules, views
from ..operators.candidates import candidates, joined
from ..operators.encode import encode_baskets, filter_baskets, lookup, select_task
from ..operators.hierarchy import numeric_levels, rebalance
from ..operators.support import large_counts, node_counts, without_orphans
from ..operators.taxonomy import assign_codes, from_chain, generalise_items
from ..plans import workloads as W
from ..plans.schedules import SCHEDULES, choose_schedule, mine, profile
from ..sources.tables import table
from . import sql as S

SETTINGS = {
    "a": ("order", Thresholds.percent(15, 1, "0.15", "0.05", minconf=(40, 12, 7, 5))),
    "b": ("cust2y", Thresholds.percent(47, 12, 4, 2, minconf=(65, 25, 9, 8))),
    "geo": ("geo", Thresholds.percent(20, 2, "0.2", minconf=(40, 20, 10))),
}
W1 = Thresholds.percent(5, "0.5", "0.1", minconf=(15, 5, 3))


def _encoded(spark, sf_dir, name):
    return W.encoded(spark, sf_dir, SETTINGS[name][0], name)


def _mined(spark, sf_dir, name, schedule="refine_once_wide", counting="auto", max_k=None, levels=None):
    """Mined for one query: queries share nothing, so each reads its tables. Sets of the upper ``levels``
    and of up to ``max_k`` items depend on no others."""
    baskets, tax = _encoded(spark, sf_dir, name)
    return mine(baskets, tax, SETTINGS[name][1].upto(levels), schedule, counting, max_k)


QUERIES: dict = {}
ORACLES: dict = {}


def register(key: str, oracle: str | None = None, /, **given):
    def put(f):
        QUERIES[key] = partial(f, **given) if given else f
        if oracle:
            ORACLES[key] = oracle
        return f

    return put


# --- encoding -------------------------------------------------------------------------------


def _codes(spark, sf_dir, name):
    tax = W.TAXONOMIES[name](spark, sf_dir)
    return tax.items.select("item", "code")


def _level_codes(spark, sf_dir, name):
    tax = W.TAXONOMIES[name](spark, sf_dir)
    return tax.items.select("item", *(generalise(F.col("code"), tax.layout.mask(i)).alias(f"n{i}") for i in range(1, tax.depth + 1)))


for _name in ("a", "b", "geo"):
    _h = len(S.PATHS[_name][2])
    register(f"q_codes_{_name}", f"WITH {S.codes(_name)} SELECT item, n{_h} AS code FROM coded", name=_name)(_codes)
    register(f"q_level_codes_{_name}", f"WITH {S.codes(_name)} SELECT item, {', '.join(f'n{i}' for i in range(1, _h + 1))} FROM coded", name=_name)(_level_codes)
    _bk = SETTINGS[_name][0]

    def _t1(spark, sf_dir, name):
        return _encoded(spark, sf_dir, name)[0].select("tid", F.explode("items").alias("code"))

    register(f"q_encode_{_bk}_{_name}", f"{S.encoded(_name, _bk)} SELECT DISTINCT tid, n{_h} AS code FROM t1", name=_name)(_t1)


@register("q_generalised_items", f"SELECT {S.NOUN} AS noun, p_type AS type, p_brand AS brand, CAST(count(*) AS BIGINT) AS n_members, min(p_partkey) AS first_member FROM part GROUP BY ALL")
def _generalised(spark, sf_dir):
    found = generalise_items(W.part_attributes(spark, sf_dir), ["noun", "type", "brand"], "item")
    return found.select("noun", "type", "brand", F.size("members").cast("long").alias("n_members"), F.get("members", F.lit(0)).alias("first_member"))


@register("q_basket_stats", f"{S.encoded('a', 'order')}, b AS (SELECT tid, count(DISTINCT n4) AS s FROM t1 GROUP BY tid) SELECT CAST(count(*) AS BIGINT) AS baskets, CAST(sum(s) AS BIGINT) AS items, CAST(max(s) AS BIGINT) AS longest FROM b")
def _basket_stats(spark, sf_dir):
    size = F.size("items")
    return _encoded(spark, sf_dir, "a")[0].agg(F.count(F.lit(1)).alias("baskets"), F.sum(size).cast("long").alias("items"), F.max(size).cast("long").alias("longest"))


# --- large nodes, filtered tables, candidates ---------------------------------------------------


def _ones(spark, sf_dir, name, level):
    return _mined(spark, sf_dir, name, max_k=1, levels=level).itemsets.where(f"k = 1 and level = {level}").select(F.get("itemset", F.lit(0)).alias("code"), "n")


def _ones_all(spark, sf_dir, name):
    baskets, tax = _encoded(spark, sf_dir, name)
    th = SETTINGS[name][1]
    n = baskets.count()
    levels = range(1, tax.depth + 1)
    counts = large_counts(baskets, levels, {i: th.count(i, n) for i in levels}, tax)
    return without_orphans(counts.localCheckpoint(), levels, tax).select(F.col("level").alias("lvl"), "code", "n")


def _filtered(spark, sf_dir, name, level):
    baskets, tax = _encoded(spark, sf_dir, name)
    ones = _mined(spark, sf_dir, name, max_k=1, levels=level).itemsets.where("k = 1").select("level", F.get("itemset", F.lit(0)).alias("code"))
    for i in range(1, level + 1):
        baskets = filter_baskets(baskets, ones.where(F.col("level") == i), i, tax)
    return baskets.select("tid", F.explode("items").alias("code"))


def _cands(spark, sf_dir, name, level, k, prune=True):
    prev = _mined(spark, sf_dir, name, max_k=k - 1, levels=level).itemsets.where(f"level = {level} and k = {k - 1}").select("level", "itemset")
    found = candidates(prev, k) if prune else joined(prev, k)
    return found.select(F.col("level").alias("lvl"), pattern(F.col("itemset")).alias("pattern"))


for _name in ("a", "b", "geo"):
    _bk, _th = SETTINGS[_name]
    _head = f"{S.encoded(_name, _bk)}, {S.ones(_name, _th)}"
    for _i in range(1, _th.levels + 1):
        register(f"q_l1_{_name}_lv{_i}", f"{_head} SELECT code, CAST(n AS BIGINT) AS n FROM big{_i}", name=_name, level=_i)(_ones)
    register(f"q_l1_all_levels_{_name}", _head + " " + " UNION ALL ".join(f"SELECT {i} AS lvl, code, CAST(n AS BIGINT) AS n FROM big{i}" for i in range(1, _th.levels + 1)), name=_name)(_ones_all)
for _name in ("a", "geo"):
    _bk, _th = SETTINGS[_name]
    _h = _th.levels
    _head = f"{S.encoded(_name, _bk)}, {S.ones(_name, _th)}"
    for _i in range(1, _h):
        _keep = " AND ".join(f"n{j} IN (SELECT code FROM big{j})" for j in range(1, _i + 1))
        register(f"q_filter_{_name}_t{_i + 1}", f"{_head} SELECT DISTINCT tid, n{_h} AS code FROM t1 WHERE {_keep}", name=_name, level=_i)(_filtered)
    for _i in (1, 2):
        _two = f"{_head}, {S.rows_of(_i)}"
        register(f"q_candidates_{_name}_lv{_i}_k2", f"{_head} SELECT {_i} AS lvl, CAST(a.code AS VARCHAR) || '|' || CAST(b.code AS VARCHAR) AS pattern FROM big{_i} a JOIN big{_i} b ON a.code < b.code", name=_name, level=_i, k=2)(_cands)
        _sets = f"set{_i}_2 AS (SELECT a.c AS c1, b.c AS c2, count(*) AS n FROM f{_i} a JOIN f{_i} b ON a.tid = b.tid AND a.c < b.c GROUP BY a.c, b.c HAVING count(*) >= {S.least(_th.minsup[_i - 1])})"
        _three = f"{_two}, {_sets} SELECT {_i} AS lvl, CAST(x.c1 AS VARCHAR) || '|' || CAST(x.c2 AS VARCHAR) || '|' || CAST(y.c2 AS VARCHAR) AS pattern FROM set{_i}_2 x JOIN set{_i}_2 y ON x.c1 = y.c1 AND x.c2 < y.c2"
        register(f"q_candidates_{_name}_lv{_i}_k3", f"{_three} JOIN set{_i}_2 z ON z.c1 = x.c2 AND z.c2 = y.c2", name=_name, level=_i, k=3)(_cands)
    register(f"q_joined_{_name}_lv2_k3", _three, name=_name, level=2, k=3, prune=False)(_cands)


# --- schedules and counting ------------------------------------------------------------------


def _schedule(spark, sf_dir, name, schedule, k):
    return _mined(spark, sf_dir, name, schedule, max_k=k).named().where(F.col("k") == k)


def _counting(spark, sf_dir, counting):
    return _mined(spark, sf_dir, "geo", "refine_once_wide", counting, 3).named().where("k > 1")


for _name in ("a", "b", "geo"):
    for _k in (1, 2, 3):
        _text = S.mined(_name, SETTINGS[_name][0], SETTINGS[_name][1], _k)
        for _s in SCHEDULES:
            register(f"q_{_s}_{_name}_k{_k}", _text, name=_name, schedule=_s, k=_k)(_schedule)
_two_three = f"SELECT * FROM ({S.mined('geo', 'geo', SETTINGS['geo'][1], 2)}) UNION ALL SELECT * FROM ({S.mined('geo', 'geo', SETTINGS['geo'][1], 3)})"
for _c in ("enumerate", "extend", "trie", "compressed"):
    register(f"q_count_{_c}_geo", _two_three, counting=_c)(_counting)


@register("q_v1_minus_v2", "SELECT 0 AS lvl, 0 AS k, '' AS pattern, CAST(0 AS BIGINT) AS n WHERE 1 = 0")
def _difference(spark, sf_dir):
    """Itemsets that any schedule has and another lacks: none."""
    first = _mined(spark, sf_dir, "geo", SCHEDULES[0]).named()
    out = None
    for s in SCHEDULES[1:]:
        other = _mined(spark, sf_dir, "geo", s).named()
        both = first.exceptAll(other).unionByName(other.exceptAll(first))
        out = both if out is None else out.unionByName(both)
    return out


# --- rules -------------------------------------------------------------------------------------


def _rules(spark, sf_dir, name):
    found = rules.derive_rules(_mined(spark, sf_dir, name).itemsets, SETTINGS[name][1])
    return found.select(F.col("level").alias("lvl"), pattern(F.col("antecedent")).alias("antecedent"), pattern(F.col("consequent")).alias("consequent"), "n_both", "n_ante")


for _name in ("a", "geo"):
    register(f"q_rules_{_name}", S.all_rules(_name, *SETTINGS[_name]), name=_name)(_rules)


@register("q_strong_check", "SELECT 0 AS lvl, CAST(0 AS BIGINT) AS code WHERE 1 = 0")
def _strong(spark, sf_dir):
    result = _mined(spark, sf_dir, "a")
    ones = result.itemsets.where("k = 1").select("level", F.get("itemset", F.lit(0)).alias("code"))
    return rules.verify_strong(rules.derive_rules(result.itemsets, SETTINGS["a"][1]), ones, result.tax).select(F.col("level").alias("lvl"), "code")


@register("q_top_rules", f"SELECT lvl, antecedent, consequent, n_both, n_ante FROM (SELECT *, row_number() OVER (PARTITION BY lvl ORDER BY n_both DESC, antecedent, consequent) AS r FROM ({S.all_rules('a', *SETTINGS['a'])})) WHERE r <= 5")
def _top_rules(spark, sf_dir):
    best = Window.partitionBy("lvl").orderBy(F.desc("n_both"), "antecedent", "consequent")
    return _rules(spark, sf_dir, "a").withColumn("r", F.row_number().over(best)).where("r <= 5").drop("r")


# --- statement and two-sided mining -------------------------------------------------------------


def _w1_relevant_rows(spark, sf_dir):
    tax = assign_codes(W.part_attributes(spark, sf_dir).where("size < 21"), "item", ["noun", "type", "brand"])
    return W.bk_order(spark, sf_dir), tax


@register("q_w1_relevant", f"{S.encoded('w1', 'order')} SELECT DISTINCT tid, n3 AS code FROM t1")
def _w1_relevant(spark, sf_dir):
    rows, tax = _w1_relevant_rows(spark, sf_dir)
    return encode_baskets(select_task(rows, tax.items.select("item"), "item"), tax, "long").select("tid", F.col("item").alias("code"))


W1_STATEMENT = """
MINE ITEMSETS FROM lineitem JOIN part ON l_partkey = p_partkey
BASKET BY l_orderkey ITEM l_partkey
LEVELS (split_part(p_name, ' ', 2), p_type, p_brand)
WHERE p_size < 21
SUPPORT (5%, 0.5%, 0.1%) CONFIDENCE (15%, 5%, 3%)
"""


@register("q_w1_statement", S.mined_all("w1", "order", W1))
def _w1_statement(spark, sf_dir):
    from ..plans.query import mine_sql

    return mine_sql(spark, W1_STATEMENT, {n: table(spark, sf_dir, n) for n in ("lineitem", "part")}).named()


BETWEEN = Thresholds.percent(5, "0.3", "0.1")


def _between(spark, sf_dir, level):
    tax = W.tax_a(spark, sf_dir)
    nouns = W.part_attributes(spark, sf_dir).select("item", (F.col("noun") == "bolt").alias("is_left"), (F.col("noun") == "gear").alias("is_right"))
    n = _encoded(spark, sf_dir, "a")[0].count()
    rows = W.bk_order(spark, sf_dir).join(lookup(tax.items.join(nouns, "item")), "item").where("is_left or is_right").select("tid", "code", "is_left", "is_right")
    found = between.mine_between(rows, tax, BETWEEN.upto(level), n)
    return found.where(F.col("level") == level).select("left", "right", "n_both", "n_left", "n_right")


for _i in (1, 2, 3):
    _sides = []
    for _side, _noun in (("x", "bolt"), ("y", "gear")):
        for _j in range(1, _i + 1):
            _par = f" AND n{_j - 1} IN (SELECT c FROM {_side}{_j - 1})" if _j > 1 else ""
            _sides.append(f"{_side}{_j} AS (SELECT n{_j} AS c, count(DISTINCT tid) AS n FROM t1 WHERE n1 IN (SELECT n1 FROM coded JOIN part ON item = p_partkey WHERE {S.NOUN} = '{_noun}'){_par} GROUP BY n{_j} HAVING count(DISTINCT tid) >= {S.least(BETWEEN.minsup[_j - 1])})")
    register(
        f"q_between_lv{_i}",
        f'{S.encoded("a", "order")}, {", ".join(_sides)}, l AS (SELECT DISTINCT tid, n{_i} AS c FROM t1 WHERE n{_i} IN (SELECT c FROM x{_i})), r AS (SELECT DISTINCT tid, n{_i} AS c FROM t1 WHERE n{_i} IN (SELECT c FROM y{_i})), p AS (SELECT l.c AS a, r.c AS b, count(*) AS n FROM l JOIN r USING (tid) GROUP BY l.c, r.c HAVING count(*) >= {S.least(BETWEEN.minsup[_i - 1])}) SELECT p.a AS "left", p.b AS "right", CAST(p.n AS BIGINT) AS n_both, CAST(x{_i}.n AS BIGINT) AS n_left, CAST(y{_i}.n AS BIGINT) AS n_right FROM p JOIN x{_i} ON x{_i}.c = p.a JOIN y{_i} ON y{_i}.c = p.b',
        level=_i,
    )(_between)


# --- crossing, views ---------------------------------------------------------------------------

CROSS = Thresholds.percent(40, 5, "0.3")


def _crossed(spark, sf_dir, max_k=None, levels=None):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    return crossing.mine_crossing(mine(baskets, tax, CROSS.upto(levels), "refine_once_wide", max_k=1), baskets, max_k=max_k)


def _crossing(spark, sf_dir, level, k):
    """Sets of one level and size; larger ones than asked for are not mined."""
    return _crossed(spark, sf_dir, k, level).where(f"level = {level} and k = {k}").select(pattern(F.col("itemset")).alias("pattern"), "n")


for _i in (2, 3):
    _pool = " UNION ALL ".join(f"SELECT DISTINCT tid, n{j} AS c, {j} AS d{', ' + ', '.join(f'n{m} AS a{m}' for m in range(1, 4))} FROM (SELECT tid, n{j}, {', '.join(f'n{m}' if m <= j else f'0 AS n{m}' for m in range(1, 4) if m != j)} FROM t1) WHERE n{j} IN (SELECT code FROM big{j})" for j in range(1, _i + 1))
    _apart = lambda x, y: f"NOT ({x}.c = {y}.a1 OR {x}.c = {y}.a2 OR {x}.c = {y}.a3 OR {y}.c = {x}.a1 OR {y}.c = {x}.a2 OR {y}.c = {x}.a3)"
    _base = f"{S.encoded('geo', 'geo')}, {S.ones('geo', CROSS, _i)}, pool AS ({_pool})"
    register(f"q_crossing_geo_lv{_i}_k2", f"{_base} SELECT CAST(x.c AS VARCHAR) || '|' || CAST(y.c AS VARCHAR) AS pattern, CAST(count(*) AS BIGINT) AS n FROM pool x JOIN pool y ON x.tid = y.tid AND x.c < y.c AND greatest(x.d, y.d) = {_i} AND {_apart('x', 'y')} GROUP BY x.c, y.c HAVING count(*) >= {S.least(CROSS.minsup[_i - 1])}", level=_i, k=2)(_crossing)
register(
    "q_crossing_geo_lv2_k3",
    f"{S.encoded('geo', 'geo')}, {S.ones('geo', CROSS, 2)}, pool AS ({' UNION ALL '.join(f'SELECT DISTINCT tid, n{j} AS c, {j} AS d, n1 AS a1, ' + ('n2' if j == 2 else '0') + f' AS a2, 0 AS a3 FROM t1 WHERE n{j} IN (SELECT code FROM big{j})' for j in (1, 2))}) SELECT CAST(x.c AS VARCHAR) || '|' || CAST(y.c AS VARCHAR) || '|' || CAST(z.c AS VARCHAR) AS pattern, CAST(count(*) AS BIGINT) AS n FROM pool x JOIN pool y ON x.tid = y.tid AND x.c < y.c AND {_apart('x', 'y')} JOIN pool z ON z.tid = x.tid AND y.c < z.c AND {_apart('x', 'z')} AND {_apart('y', 'z')} WHERE greatest(x.d, y.d, z.d) = 2 GROUP BY x.c, y.c, z.c HAVING count(*) >= {S.least(CROSS.minsup[1])}",
    level=2,
    k=3,
)(_crossing)


# ``_base`` and ``_apart`` are those of level 3 here.
register(
    "q_crossing_geo_lv3_k3",
    f"""{_base}
    SELECT CAST(x.c AS VARCHAR) || '|' || CAST(y.c AS VARCHAR) || '|' || CAST(z.c AS VARCHAR) AS pattern, CAST(count(*) AS BIGINT) AS n
    FROM pool x
    JOIN pool y ON x.tid = y.tid AND x.c < y.c AND {_apart('x', 'y')}
    JOIN pool z ON y.tid = z.tid AND y.c < z.c AND {_apart('x', 'z')} AND {_apart('y', 'z')}
    WHERE greatest(x.d, y.d, z.d) = 3
    GROUP BY x.c, y.c, z.c HAVING count(*) >= {S.least(CROSS.minsup[2])}""",
    level=3,
    k=3,
)(_crossing)


@register("q_rules_crossing_geo")
def _crossing_rules(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    found = rules.derive_crossing_rules(_crossed(spark, sf_dir), None, tax, Thresholds.percent(40, 5, "0.3", minconf=(50, 30, 20)), baskets)
    return found.select(F.col("level").alias("lvl"), pattern(F.col("antecedent")).alias("antecedent"), pattern(F.col("consequent")).alias("consequent"), "n_both", "n_ante")


FAMILY, MEMBER = views.View("family", (1, 2)), views.View("member", (1, 3))
ONE_PERCENT = Thresholds.percent(1)


def _view(spark, sf_dir, one, other):
    baskets, tax = _encoded(spark, sf_dir, "a")
    found = views.view_pairs(baskets, one, other, ONE_PERCENT.count(1, baskets.count()), tax)
    return found.select("code_a", "code_b", "n")


_lay = S.layout("a")
_views = f"{S.encoded('a', 'order')}, family AS (SELECT DISTINCT tid, n2 AS c, n1 AS r FROM t1), member AS (SELECT DISTINCT tid, n1 + (n3 - n2) AS c, n1 AS r FROM t1)" + "".join(f", big_{v} AS (SELECT c FROM {v} GROUP BY c HAVING count(*) >= {S.least(ONE_PERCENT.minsup[0])})" for v in ("family", "member"))
for _key, _x, _y, _vx, _vy in (("q_view_family", "family", "family", FAMILY, FAMILY), ("q_view_digit", "member", "member", MEMBER, MEMBER), ("q_view_cross", "family", "member", FAMILY, MEMBER)):
    _rel = "x.c < y.c" if _x == _y else "x.r <> y.r"
    register(_key, f"{_views} SELECT x.c AS code_a, y.c AS code_b, CAST(count(*) AS BIGINT) AS n FROM {_x} x JOIN {_y} y ON x.tid = y.tid AND {_rel} WHERE x.c IN (SELECT c FROM big_{_x}) AND y.c IN (SELECT c FROM big_{_y}) GROUP BY x.c, y.c HAVING count(*) >= {S.least(ONE_PERCENT.minsup[0])}", one=_vx, other=_vy)(_view)


# --- hierarchies ---------------------------------------------------------------------------------


@register("q_ntile_price", "SELECT p_partkey AS item, CAST(ntile(4) OVER (ORDER BY p_retailprice, p_partkey) AS INT) AS quarter FROM part")
def _ntile(spark, sf_dir):
    # A total order over the items: one partition of the (dimension) table.
    return W.part_attributes(spark, sf_dir).select("item", F.ntile(4).over(Window.orderBy("price", "item")).alias("quarter"))


@register("q_price_bins", "WITH e AS (SELECT min(p_retailprice) AS lo, max(p_retailprice) AS hi FROM part), b AS (SELECT p_partkey AS item, p_retailprice AS v, least(15, (SELECT count(*) FROM (SELECT unnest(range(1, 16)) AS i) WHERE p_retailprice >= lo + (hi - lo) * i / 16)) AS bin FROM part, e) SELECT item, CAST(bin // 4 + 1 AS INT) AS bin1, CAST(bin % 4 + 1 AS INT) AS bin2 FROM b")
def _price_bins(spark, sf_dir):
    return numeric_levels(W.part_attributes(spark, sf_dir), "item", "price", [4, 4], "equiwidth").select("item", "bin1", "bin2")


def _null_paths(spark, sf_dir, nulls):
    """Part paths with the third level missing for small sizes."""
    items = W.part_attributes(spark, sf_dir).select("item", "noun", "family", F.when(F.col("size") > 10, F.col("member")).alias("member"))
    tax = assign_codes(items, "item", ["noun", "family", "member"], nulls)
    baskets = encode_baskets(W.bk_order(spark, sf_dir), tax)
    return node_counts(baskets, [3], tax).select("code", "n")


_null = f"WITH p AS (SELECT p_partkey AS item, {S.NOUN} AS p1, {S.B} // 5 AS p2, CASE WHEN p_size > 10 THEN {S.B} % 5 END AS p3 FROM part), r AS (SELECT item, dense_rank() OVER (ORDER BY p1) * {1 << 42} + dense_rank() OVER (PARTITION BY p1 ORDER BY p2) * {1 << 21} AS up, p3, dense_rank() OVER (PARTITION BY p1, p2 ORDER BY p3 NULLS LAST) AS d3 FROM p), c AS (SELECT item, CAST(up + CASE WHEN p3 IS NULL THEN 0 ELSE d3 END AS BIGINT) AS code, p3 FROM r) SELECT code, CAST(count(DISTINCT l_orderkey) AS BIGINT) AS n FROM lineitem JOIN c ON l_partkey = item"
register("q_paths_nulls_carry", _null + " GROUP BY code", nulls="carry")(_null_paths)
register("q_paths_nulls_drop", _null + " WHERE p3 IS NOT NULL GROUP BY code", nulls="drop")(_null_paths)


@register("q_chain_valid", f"WITH {S.codes('w1').replace('(SELECT * FROM part WHERE p_size < 21)', 'part')} SELECT item, n3 AS code FROM coded")
def _chain(spark, sf_dir):
    return from_chain(W.part_attributes(spark, sf_dir), "item", [("noun",), ("noun", "type"), ("noun", "type", "brand")]).items.select("item", "code")


@register("q_rebalance", f"{S.encoded('geo', 'geo')}, o AS (SELECT n2 AS code, max(n1) AS parent, count(DISTINCT tid) AS n FROM t1 GROUP BY n2), w AS (SELECT *, coalesce(sum(CASE WHEN n < 1500 THEN n ELSE 0 END) OVER s, 0) AS before, coalesce(sum(CASE WHEN n < 1500 THEN 1 ELSE 0 END) OVER s, 0) AS seen FROM o WINDOW s AS (PARTITION BY parent ORDER BY code ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) SELECT code, CAST(n AS BIGINT) AS n, CASE WHEN n >= 1500 THEN 'own:' || CAST(code AS VARCHAR) ELSE 'grp:' || CAST(greatest(CAST(before AS BIGINT) // 1500, CAST(seen AS BIGINT) // 3) AS VARCHAR) END AS grp FROM w")
def _rebalance(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    ones = node_counts(baskets, [2], tax)
    nodes = ones.select("level", "code", generalise(F.col("code"), tax.layout.mask(1)).alias("parent"))
    return rebalance(nodes, ones, 3, 1500).select("code", "n", "grp")


# --- baselines -----------------------------------------------------------------------------------


def _flat_sql(level: int, share, k: int) -> str:
    one = f"{S.encoded('geo', 'geo')}, big AS (SELECT n{level} AS c, count(DISTINCT tid) AS n FROM t1 GROUP BY n{level} HAVING count(DISTINCT tid) >= {S.least(share)}), f AS (SELECT DISTINCT tid, n{level} AS c FROM t1 WHERE n{level} IN (SELECT c FROM big))"
    if k == 1:
        return f"{one} SELECT {level} AS lvl, 1 AS k, CAST(c AS VARCHAR) AS pattern, CAST(n AS BIGINT) AS n FROM big"
    return f"{one} SELECT {level} AS lvl, 2 AS k, CAST(a.c AS VARCHAR) || '|' || CAST(b.c AS VARCHAR) AS pattern, CAST(count(*) AS BIGINT) AS n FROM f a JOIN f b ON a.tid = b.tid AND a.c < b.c GROUP BY a.c, b.c HAVING count(*) >= {S.least(share)}"


def _flat(spark, sf_dir, level):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    found = baselines.mine_flat(baskets, level, SETTINGS["geo"][1].minsup[level - 1], tax, 2).itemsets
    return found.select(F.lit(level).alias("lvl"), "k", pattern(F.col("itemset")).alias("pattern"), "n")


def _fpgrowth(spark, sf_dir, level):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    low = SETTINGS["geo"][1].count(level, baskets.count())
    found = baselines.mine_fpgrowth(baskets, level, low, tax).where("k <= 2")
    return found.select(F.lit(level).alias("lvl"), "k", pattern(F.col("itemset")).alias("pattern"), "n")


for _i in (1, 2):
    _share = SETTINGS["geo"][1].minsup[_i - 1]
    _text = f"SELECT * FROM ({_flat_sql(_i, _share, 1)}) UNION ALL SELECT * FROM ({_flat_sql(_i, _share, 2)})"
    register(f"q_flat_lv{_i}", _text, level=_i)(_flat)
    register(f"q_fpgrowth_lv{_i}", _text, level=_i)(_fpgrowth)


@register("q_independent_levels", " UNION ALL ".join(f"SELECT * FROM ({_flat_sql(i, SETTINGS['geo'][1].minsup[i - 1], k)})" for i in (1, 2, 3) for k in (1, 2)))
def _independent(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    found = baselines.mine_levels_independently(baskets, SETTINGS["geo"][1], tax, 2)
    return found.select(F.col("level").alias("lvl"), "k", pattern(F.col("itemset")).alias("pattern"), "n")


@register("q_extended", f"{S.encoded('geo', 'geo')}, e AS (SELECT DISTINCT tid, n1 AS c, n1 AS r, n1 AS m FROM t1 UNION SELECT DISTINCT tid, n2, n1, n2 FROM t1 UNION SELECT DISTINCT tid, n3, n1, n2 FROM t1), g AS (SELECT c FROM e GROUP BY c HAVING count(*) >= {S.least(Thresholds.percent(10).minsup[0])}), f AS (SELECT * FROM e WHERE c IN (SELECT c FROM g)) SELECT CAST(a.c AS VARCHAR) || '|' || CAST(b.c AS VARCHAR) AS pattern, CAST(count(*) AS BIGINT) AS n FROM f a JOIN f b ON a.tid = b.tid AND a.c < b.c AND a.c <> b.r AND a.c <> b.m AND b.c <> a.r AND b.c <> a.m GROUP BY a.c, b.c HAVING count(*) >= {S.least(Thresholds.percent(10).minsup[0])}")
def _extended(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    found = baselines.mine_extended(baskets, Thresholds.percent(10).minsup[0], tax, 2)
    return found.where("k = 2").select(pattern(F.col("itemset")).alias("pattern"), "n")


@register("q_bruteforce_pairs", f"{S.encoded('geo', 'geo')}, f AS (SELECT DISTINCT tid, n2 AS c FROM t1) SELECT CAST(a.c AS VARCHAR) || '|' || CAST(b.c AS VARCHAR) AS pattern, CAST(count(*) AS BIGINT) AS n FROM f a JOIN f b ON a.tid = b.tid AND a.c < b.c GROUP BY a.c, b.c")
def _brute(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    return baselines.brute_force(baskets, 2, 2, tax).select(pattern(F.col("itemset")).alias("pattern"), "n")


# --- measures ------------------------------------------------------------------------------------


@register("q_pass_ledger")
def _ledger(spark, sf_dir):
    out = None
    for s in SCHEDULES:
        df = _mined(spark, sf_dir, "geo", s).ledger.frame(spark)
        out = df if out is None else out.unionByName(df)
    return out


def _survival(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "a")
    return profile(baskets, tax, SETTINGS["a"][1])


@register("q_filter_strength")
def _strength(spark, sf_dir):
    rows = spark.createDataFrame(sorted(_survival(spark, sf_dir).items()), "lvl int, kept double")
    return rows.withColumn("before", F.lag("kept").over(Window.orderBy("lvl")))


@register("q_schedule_choice")
def _choice(spark, sf_dir):
    return spark.createDataFrame([(choose_schedule(_survival(spark, sf_dir)),)], "schedule string")


# --- words and events ------------------------------------------------------------------------------

EVENT = Thresholds.percent(90, 60, 20)


def _events(spark, sf_dir, level):
    baskets, tax = W.encoded(spark, sf_dir, "user", "event")
    return mine(baskets, tax, EVENT.upto(level), "refine_once").named().where(F.col("lvl") == level)


for _i in (1, 2, 3):
    register(f"q_event_user_lv{_i}", f"SELECT * FROM ({S.mined_all('event', 'user', EVENT)}) WHERE lvl = {_i}", level=_i)(_events)

#: The six settings of the threshold sweep on words (in per cent), from the strongest down.
WORD_SWEEP = W.SETTINGS["w8"][2]


def _word_sql(thresholds) -> str:
    """Large sets of every size of the three levels; nodes are named by the letters they stand for."""
    low = lambda i: S.least(thresholds.minsup[i - 1])
    ones = S.ones("word", thresholds)
    rows = ", ".join(S.rows_of(i) for i in (1, 2, 3))
    return f"""
WITH RECURSIVE words AS (
  SELECT DISTINCT doc_id AS tid, unnest(regexp_extract_all(lower(text), '[a-z]{{3,}}')) AS w FROM documents WHERE lang = 'en'
), t1 AS (SELECT DISTINCT tid, substr(w, 1, 1) AS n1, substr(w, 1, 2) AS n2, w AS n3 FROM words),
total AS (SELECT count(DISTINCT tid) AS n FROM t1), {ones}, {rows}, {S.grown((1, 2, 3), low)}
{S.MINED_ALL}"""


def _words(spark, sf_dir, step):
    words = W.doc_words(spark, sf_dir)
    # The vocabulary is used many times over; the texts are searched for it once.
    items = words.select("item", F.substring("word", 1, 1).alias("first"), F.substring("word", 1, 2).alias("two"), "word").distinct().localCheckpoint()
    tax = assign_codes(items, "item", ["first", "two", "word"])
    names = tax.nodes().select("level", "code", "label")
    result = mine(encode_baskets(words.select("tid", "item"), tax), tax, W.percent(WORD_SWEEP[step]), "refine_once_wide", "trie")
    named = result.itemsets.select("level", "k", "itemset", "n", F.explode("itemset").alias("code")).join(names, ["level", "code"])
    named = named.groupBy("level", "k", "itemset", "n").agg(F.array_join(F.array_sort(F.collect_list("label")), "|").alias("pattern"))
    return named.select(F.col("level").alias("lvl"), "k", "pattern", "n")


for _i, _setting in enumerate(WORD_SWEEP):
    register(f"q_words_step{_i + 1}", _word_sql(W.percent(_setting)), step=_i)(_words)

# --- the other settings of the experiments on the given tables --------------------------------------


def _workload(spark, sf_dir, baskets, tax, thresholds):
    rows, taxonomy = W.encoded(spark, sf_dir, baskets, tax)
    return mine(rows, taxonomy, thresholds, "refine_once_wide").named()


for _key, _workload_name, _step in (("q_w4_printed", "w4", 0), ("q_w4_low", "w4", 2), ("q_w5_printed", "w5", 0), ("q_w6_low", "w6", 1), ("q_w7", "w7", 0), ("q_w7_low", "w7", 1)):
    _bk, _tax, _settings = W.SETTINGS[_workload_name]
    _th = W.percent(_settings[_step])
    register(_key, S.mined_all(_tax, _bk, _th), baskets=_bk, tax=_tax, thresholds=_th)(_workload)
