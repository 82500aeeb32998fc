"""SQL of the same definitions, for the driver's comparison: chains of common table expressions
over the plain tables. Codes use the same bit fields, so patterns compare as text."""

from __future__ import annotations

from fractions import Fraction

from ..functions.codes import Layout

NOUN, ADJ = "split_part(p_name, ' ', 2)", "split_part(p_name, ' ', 1)"
B = "(CAST(split_part(p_brand, '#', 2) AS INT) - 1)"
ADJ_RANK = f"(list_position(['blue','cold','hot','large','new','old','red','small'], {ADJ}) - 1)"

PATHS = {
    "a": ("p_partkey", "part", [NOUN, f"{B} // 5", f"{B} % 5", "(p_size - 1) // 10"]),
    "b": ("p_partkey", "part", [f"{NOUN} || ' ' || CAST({ADJ_RANK} // 4 AS VARCHAR)", "p_type", "(p_size - 1) // 17", f"{ADJ_RANK} % 4"]),
    "w1": ("p_partkey", "(SELECT * FROM part WHERE p_size < 21)", [NOUN, "p_type", "p_brand"]),
    "geo": ("s_suppkey", "supplier JOIN nation ON s_nationkey = n_nationkey", ["n_regionkey", "n_nationkey", "s_suppkey"]),
    "event": ("item", "(SELECT DISTINCT event_type || '/' || json_extract_string(props, '$.k') AS item, event_type, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events)", ["event_type", "k // 10", "k"]),
}
LINES = {
    "order": "SELECT l_orderkey AS tid, l_partkey AS item FROM lineitem",
    "geo": "SELECT l_orderkey AS tid, l_suppkey AS item FROM lineitem",
    "cust2y": "SELECT o_custkey * 10000 + year(o_orderdate) // 2 AS tid, l_partkey AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "user": "SELECT user_id AS tid, event_type || '/' || json_extract_string(props, '$.k') AS item FROM events",
}


def layout(tax: str) -> Layout:
    return Layout.even(len(PATHS[tax][2]))


def codes(tax: str) -> str:
    """CTEs up to ``coded(item, n1, n2, …)``: the node of each item at each level."""
    key, source, exprs = PATHS[tax]
    h, lay = len(exprs), layout(tax)
    cols = ", ".join(f"{e} AS p{i}" for i, e in enumerate(exprs, 1))
    ranks = ", ".join(f"dense_rank() OVER ({f'PARTITION BY {", ".join(f"p{j}" for j in range(1, i))} ' if i > 1 else ''}ORDER BY p{i}) AS d{i}" for i in range(1, h + 1))
    nodes = ", ".join("CAST(" + " + ".join(f"d{j} * {1 << lay.shift(j)}" for j in range(1, i + 1)) + f" AS BIGINT) AS n{i}" for i in range(1, h + 1))
    return f"paths AS (SELECT {key} AS item, {cols} FROM {source}), ranked AS (SELECT item, {ranks} FROM paths), coded AS (SELECT item, {nodes} FROM ranked)"


def encoded(tax: str, baskets: str) -> str:
    """… up to ``t1(tid, n1, …)``, distinct, and ``total(n)``."""
    h = len(PATHS[tax][2])
    cols = ", ".join(f"n{i}" for i in range(1, h + 1))
    return f"WITH {codes(tax)}, lines AS ({LINES[baskets]}), t1 AS (SELECT DISTINCT tid, {cols} FROM lines JOIN coded USING (item)), total AS (SELECT count(DISTINCT tid) AS n FROM t1)"


def least(share: Fraction, n: str = "(SELECT n FROM total)") -> str:
    return f"(({n} * {share.numerator} + {share.denominator - 1}) // {share.denominator})"


def ones(tax: str, thresholds, upto: int | None = None, parents: bool = True) -> str:
    """CTEs ``big1(code, n), …``: large nodes of each level, under large parents."""
    out = []
    for i in range(1, (upto or thresholds.levels) + 1):
        parent = f"WHERE n{i - 1} IN (SELECT code FROM big{i - 1})" if i > 1 and parents else ""
        out.append(f"big{i} AS (SELECT n{i} AS code, count(DISTINCT tid) AS n FROM t1 {parent} GROUP BY n{i} HAVING count(DISTINCT tid) >= {least(thresholds.minsup[i - 1])})")
    return ", ".join(out)


def rows_of(level: int) -> str:
    return f"f{level} AS (SELECT DISTINCT tid, n{level} AS c FROM t1 WHERE n{level} IN (SELECT code FROM big{level}))"


def sets(tax: str, thresholds, k: int) -> str:
    """CTEs ``set{level}_{k}(itemset columns, n)`` of each level for one k up to 3."""
    out = []
    for i in range(1, thresholds.levels + 1):
        if k == 1:
            continue
        t = [chr(97 + j) for j in range(k)]
        join = " ".join([f"f{i} a", *(f"JOIN f{i} {t[j]} ON {t[j]}.tid = a.tid AND {t[j - 1]}.c < {t[j]}.c" for j in range(1, k))])
        cols = ", ".join(f"{x}.c AS c{j}" for j, x in enumerate(t, 1))
        out.append(f"set{i}_{k} AS (SELECT {cols}, count(*) AS n FROM {join} GROUP BY {', '.join(f'{x}.c' for x in t)} HAVING count(*) >= {least(thresholds.minsup[i - 1])})")
    return ", ".join(out)


def mined(tax: str, baskets: str, thresholds, k: int) -> str:
    """``lvl, k, pattern, n`` of the large k-sets of all levels."""
    head = f"{encoded(tax, baskets)}, {ones(tax, thresholds)}"
    if k == 1:
        return head + " " + " UNION ALL ".join(f"SELECT {i} AS lvl, 1 AS k, CAST(code AS VARCHAR) AS pattern, CAST(n AS BIGINT) AS n FROM big{i}" for i in range(1, thresholds.levels + 1))
    head += ", " + ", ".join(rows_of(i) for i in range(1, thresholds.levels + 1)) + ", " + sets(tax, thresholds, k)
    text = " || '|' || ".join(f"CAST(c{j} AS VARCHAR)" for j in range(1, k + 1))
    return head + " " + " UNION ALL ".join(f"SELECT {i} AS lvl, {k} AS k, {text} AS pattern, CAST(n AS BIGINT) AS n FROM set{i}_{k}" for i in range(1, thresholds.levels + 1))


def grown(levels, low) -> str:
    """CTEs from ``f1, f2, …`` (a level's large nodes by basket) up to ``large(lvl, items, n)``: large
    sets of every size. A set grows by a later item, in the baskets that hold it, while it is large."""
    rows = " UNION ALL ".join(f"SELECT {i} AS lvl, tid, c FROM f{i}" for i in levels)
    least_n = "CASE lvl " + " ".join(f"WHEN {i} THEN {low(i)}" for i in levels) + " END"
    return f"""held AS ({rows}),
grown(lvl, tid, items) AS (
  SELECT lvl, tid, [c] FROM held
  UNION ALL
  SELECT lvl, tid, items FROM (
    SELECT g.lvl, g.tid, list_append(g.items, h.c) AS items, count(*) OVER (PARTITION BY g.lvl, list_append(g.items, h.c)) AS n
    FROM grown g JOIN held h ON h.lvl = g.lvl AND h.tid = g.tid AND h.c > g.items[-1]
  ) WHERE n >= {least_n}
), large AS (SELECT lvl, items, count(*) AS n FROM grown GROUP BY lvl, items)"""


def _all_sets(tax: str, baskets: str, thresholds) -> str:
    levels = range(1, thresholds.levels + 1)
    head = encoded(tax, baskets).replace("WITH ", "WITH RECURSIVE ", 1)
    return f"{head}, {ones(tax, thresholds)}, {', '.join(rows_of(i) for i in levels)}, {grown(levels, lambda i: least(thresholds.minsup[i - 1]))}"


MINED_ALL = "SELECT lvl, CAST(len(items) AS INT) AS k, array_to_string(items, '|') AS pattern, CAST(n AS BIGINT) AS n FROM large"


def mined_all(tax: str, baskets: str, thresholds) -> str:
    """``lvl, k, pattern, n`` of the large sets of every level and size."""
    return f"{_all_sets(tax, baskets, thresholds)} {MINED_ALL}"


def all_rules(tax: str, baskets: str, thresholds) -> str:
    """``lvl, antecedent, consequent, n_both, n_ante`` of the rules of sets of every size."""
    fits = " OR ".join(f"s.lvl = {i} AND s.n * {thresholds.confidence(i).denominator} >= a.n * {thresholds.confidence(i).numerator}" for i in range(1, thresholds.levels + 1))
    return f"""{_all_sets(tax, baskets, thresholds)},
halves AS (
  SELECT lvl, n, list_filter(items, lambda x, i: (mask >> (i - 1)::INT) & 1 = 1) AS ante, list_filter(items, lambda x, i: (mask >> (i - 1)::INT) & 1 = 0) AS cons
  FROM (SELECT *, unnest(range(1, (1 << len(items)::INT) - 1)) AS mask FROM large WHERE len(items) > 1)
)
SELECT s.lvl, array_to_string(s.ante, '|') AS antecedent, array_to_string(s.cons, '|') AS consequent, CAST(s.n AS BIGINT) AS n_both, CAST(a.n AS BIGINT) AS n_ante
FROM halves s JOIN large a ON a.lvl = s.lvl AND a.items = s.ante WHERE {fits}"""
