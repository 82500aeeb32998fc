"""Queries of the surrounding operators: joins, aggregations, windows, sets, functions, streams."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..functions.codes import pattern
from ..operators.encode import pack
from ..plans import workloads as W
from ..sources import basketgen, tables
from ..sources.synth import synth_baskets, synth_taxonomy
from ..streaming import baskets as streams
from . import sql as S
from .core import SETTINGS, _encoded, _mined

QUERIES: dict = {}
ORACLES: dict = {}


def register(key: str, oracle: str | None = None):
    def put(f):
        QUERIES[key] = f
        if oracle:
            ORACLES[key] = oracle
        return f

    return put


_T1 = S.encoded("a", "order")
_GEO = S.encoded("geo", "geo")


@register("q_pack_orders", "SELECT l_orderkey AS tid, CAST(count(DISTINCT l_partkey) AS BIGINT) AS n, min(l_partkey) AS first_item, max(l_partkey) AS last_item FROM lineitem GROUP BY l_orderkey")
def _pack(spark, sf_dir):
    packed = pack(W.bk_order(spark, sf_dir))
    return packed.select("tid", F.size("items").cast("long").alias("n"), F.get("items", F.lit(0)).alias("first_item"), F.element_at("items", -1).alias("last_item"))


@register("q_predicates", "SELECT p_partkey AS item, p_brand AS brand, p_size AS size FROM part WHERE p_type IN (SELECT DISTINCT p_type FROM part) AND p_name LIKE '%bolt' AND p_size BETWEEN 5 AND 20 AND p_brand IS NOT DISTINCT FROM 'Brand#3'")
def _predicates(spark, sf_dir):
    part = W.part_attributes(spark, sf_dir)
    return part.where((F.col("noun") == "bolt") & F.col("size").between(5, 20) & F.col("brand").eqNullSafe(F.lit("Brand#3"))).select("item", "brand", "size")


_JOIN = "SELECT o_custkey AS cust, CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey"


def _joined(spark, sf_dir, hint):
    orders = tables.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("k"), F.col("o_custkey").alias("cust"))
    lines = tables.table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("k"))
    return lines.join(orders.hint(hint), "k").groupBy("cust").agg(F.count(F.lit(1)).alias("n"))


@register("q_join_smj", _JOIN)
def _smj(spark, sf_dir):
    return _joined(spark, sf_dir, "merge")


@register("q_join_shj", _JOIN)
def _shj(spark, sf_dir):
    return _joined(spark, sf_dir, "shuffle_hash")


@register("q_pairs_selfjoin", f"{_T1}, f AS (SELECT DISTINCT tid, n1 AS c FROM t1) SELECT a.c AS code_a, b.c AS code_b, CAST(count(*) AS BIGINT) AS n FROM f a JOIN f b ON a.tid = b.tid AND a.c < b.c GROUP BY a.c, b.c")
def _selfjoin(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "a")
    long = baskets.select("tid", F.explode("items").alias("x")).select("tid", F.col("x").bitwiseAND(tax.layout.mask(1)).alias("c")).distinct()
    pairs = long.select("tid", F.col("c").alias("code_a")).join(long.select("tid", F.col("c").alias("code_b")), "tid").where("code_a < code_b")
    return pairs.groupBy("code_a", "code_b").agg(F.count(F.lit(1)).alias("n"))


@register("q_orphans", f"WITH {S.codes('a')} SELECT DISTINCT n4 AS code FROM coded WHERE n4 NOT IN (SELECT n4 FROM coded JOIN lineitem ON item = l_partkey)")
def _orphans(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "a")
    sold = baskets.select(F.explode("items").alias("code")).distinct()
    return tax.items.select("code").distinct().join(sold, "code", "left_anti")


@register("q_level_grid", "SELECT l.i AS lvl, t.i AS step FROM (SELECT unnest(range(1, 5)) AS i) l, (SELECT unnest(range(1, 4)) AS i) t")
def _grid(spark, sf_dir):
    return spark.range(1, 5).select(F.col("id").alias("lvl")).crossJoin(spark.range(1, 4).select(F.col("id").alias("step")))


@register("q_schedule_diff", f"WITH m AS ({S.mined('geo', *SETTINGS['geo'], 2)}) SELECT lvl, pattern, n AS n_one, n AS n_other FROM m")
def _diff(spark, sf_dir):
    one, other = (_mined(spark, sf_dir, "geo", s, max_k=2).named().where("k = 2").select("lvl", "pattern", F.col("n").alias(a)) for s, a in (("refine_each", "n_one"), ("raw_wide", "n_other")))
    return one.join(other, ["lvl", "pattern"], "full_outer")


@register("q_nodes_zero", f"WITH {S.codes('a')}, s AS (SELECT DISTINCT l_orderkey AS tid, n4 FROM lineitem JOIN coded ON item = l_partkey) SELECT c.n4 AS code, CAST(count(s.tid) AS BIGINT) AS n FROM (SELECT DISTINCT n4 FROM coded) c LEFT JOIN s USING (n4) GROUP BY c.n4")
def _zero(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "a")
    counts = baskets.select(F.explode("items").alias("code")).groupBy("code").agg(F.count(F.lit(1)).alias("n"))
    return tax.items.select("code").distinct().join(counts, "code", "left").select("code", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


@register("q_asof", "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' AND user_id IS NOT NULL THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS last_purchase FROM events")
def _asof(spark, sf_dir):
    """Each event's latest purchase by the same user: a window over the ordered events."""
    events = tables.table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    upto = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return events.select("event_id", F.last(F.when((F.col("event_type") == "purchase") & F.col("user_id").isNotNull(), F.col("event_id")), ignorenulls=True).over(upto).alias("last_purchase"))


@register("q_interval_pairs", "SELECT a.event_id AS one, b.event_id AS other FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _interval(spark, sf_dir):
    """Equal user and hour bucket first, so that each event meets only its neighbours in time."""
    events = tables.table(spark, sf_dir, "events").select("event_id", "user_id", "ts", F.date_trunc("hour", "ts").alias("hour"))
    left = events.select(F.col("event_id").alias("one"), "user_id", F.col("ts").alias("t"), F.explode(F.array("hour", F.col("hour") + F.expr("INTERVAL 1 HOUR"))).alias("hour"))
    right = events.select(F.col("event_id").alias("other"), "user_id", F.col("ts").alias("u"), "hour")
    return left.join(right, ["user_id", "hour"]).where("u > t and u <= t + INTERVAL 1 HOUR").select("one", "other")


@register("q_support_distinct", "SELECT l_partkey AS item, CAST(count(DISTINCT l_orderkey) AS BIGINT) AS n FROM lineitem GROUP BY l_partkey")
def _distinct(spark, sf_dir):
    return W.bk_order(spark, sf_dir).groupBy("item").agg(F.count_distinct("tid").alias("n"))


_ROLL = f"{_GEO} SELECT n1, n2, CAST(count(DISTINCT tid) AS BIGINT) AS n FROM t1 GROUP BY "


def _nodes(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    long = baskets.select("tid", F.explode("items").alias("x"))
    return long.select("tid", *(F.col("x").bitwiseAND(tax.layout.mask(i)).alias(f"n{i}") for i in (1, 2)))


@register("q_rollup_levels", _ROLL + "ROLLUP (n1, n2)")
def _rollup(spark, sf_dir):
    return _nodes(spark, sf_dir).rollup("n1", "n2").agg(F.count_distinct("tid").alias("n"))


@register("q_cube_views", _ROLL + "CUBE (n1, n2)")
def _cube(spark, sf_dir):
    return _nodes(spark, sf_dir).cube("n1", "n2").agg(F.count_distinct("tid").alias("n"))


@register("q_approx_profile")
def _approx(spark, sf_dir):
    rows = W.bk_order(spark, sf_dir)
    return rows.agg(F.approx_count_distinct("tid").alias("baskets"), F.percentile_approx("item", 0.5).alias("middle"), F.length(F.hex(F.count_min_sketch("item", F.lit(0.01), F.lit(0.95), F.lit(1)))).alias("sketch"))


@register("q_weighted_support", f"{_GEO}, f AS (SELECT DISTINCT tid, n1 AS c FROM t1) SELECT c AS code, CAST(count(*) AS BIGINT) AS n FROM f GROUP BY c")
def _weighted(spark, sf_dir):
    baskets, tax = _encoded(spark, sf_dir, "geo")
    top = F.array_sort(F.array_distinct(F.transform("items", lambda x: x.bitwiseAND(tax.layout.mask(1)))))
    few = baskets.select(top.alias("items")).groupBy("items").agg(F.count(F.lit(1)).alias("w"))
    return few.select(F.explode("items").alias("code"), "w").groupBy("code").agg(F.sum("w").alias("n"))


@register("q_pivot_levels", f"WITH m AS ({S.mined('geo', *SETTINGS['geo'], 1)}) SELECT k, CAST(count(*) FILTER (lvl = 1) AS BIGINT) AS lv1, CAST(count(*) FILTER (lvl = 2) AS BIGINT) AS lv2, CAST(count(*) FILTER (lvl = 3) AS BIGINT) AS lv3 FROM m GROUP BY k")
def _pivot(spark, sf_dir):
    found = _mined(spark, sf_dir, "geo", max_k=1).itemsets.where("k = 1")
    counts = found.groupBy("k").pivot("level", [1, 2, 3]).count()
    return counts.select("k", *(F.coalesce(str(i), F.lit(0)).cast("long").alias(f"lv{i}") for i in (1, 2, 3)))


@register("q_top_itemsets", f"SELECT lvl, pattern, n FROM ({S.mined('geo', *SETTINGS['geo'], 2)}) ORDER BY n DESC, lvl, pattern LIMIT 20")
def _top(spark, sf_dir):
    return _mined(spark, sf_dir, "geo", max_k=2).named().where("k = 2").select("lvl", "pattern", "n").orderBy(F.desc("n"), "lvl", "pattern").limit(20)


@register("q_all_large", S.mined_all("geo", *SETTINGS["geo"]))
def _all(spark, sf_dir):
    return _mined(spark, sf_dir, "geo").named()


@register("q_stable_sets", f"SELECT lvl, pattern FROM ({S.mined('geo', *SETTINGS['geo'], 2)}) WHERE n >= 100")
def _stable(spark, sf_dir):
    found = _mined(spark, sf_dir, "geo", max_k=2).named().where("k = 2")
    return found.where("n >= 100").select("lvl", "pattern").intersect(found.select("lvl", "pattern"))


@register("q_sliding_baskets", "SELECT a.event_id, CAST(count(*) AS BIGINT) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts - INTERVAL 1 DAY AND b.ts <= a.ts GROUP BY a.event_id")
def _sliding(spark, sf_dir):
    back = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)
    return tables.table(spark, sf_dir, "events").select("event_id", F.count(F.lit(1)).over(back).alias("n"))


@register("q_udtf_subsets", f"{_GEO}, f AS (SELECT DISTINCT tid, n1 AS c FROM t1) SELECT CAST(a.c AS VARCHAR) || '|' || CAST(b.c AS VARCHAR) AS pattern, CAST(count(*) AS BIGINT) AS n FROM f a JOIN f b ON a.tid = b.tid AND a.c < b.c GROUP BY a.c, b.c")
def _udtf(spark, sf_dir):
    udfs.register(spark)
    baskets, tax = _encoded(spark, sf_dir, "geo")
    top = baskets.select(F.array_distinct(F.transform("items", lambda x: x.bitwiseAND(tax.layout.mask(1)))).alias("items"))
    found = spark.sql("SELECT itemset FROM {top}, LATERAL subsets(items, 2)", top=top)
    return found.groupBy(pattern(F.col("itemset")).alias("pattern")).agg(F.count(F.lit(1)).alias("n"))


@register("q_udaf_jaccard")
def _jaccard(spark, sf_dir):
    nodes = _nodes(spark, sf_dir).groupBy("tid").agg(F.max(F.col("n1") == 1 << 42).alias("a"), F.max(F.col("n1") == 2 << 42).alias("b"))
    return nodes.agg(udfs.basket_jaccard("a", "b").alias("jaccard"))


@register("q_synth_baskets")
def _synth(spark, sf_dir):
    return synth_baskets(spark, 100_000, mean_set=2, mean_basket=5)


@register("q_synth_baskets_wide")
def _synth_wide(spark, sf_dir):
    return synth_baskets(spark, 100_000, mean_set=4, mean_basket=10)


@register("q_basketgen")
def _basketgen(spark, sf_dir):
    """A drawn basket for each given order, of items numbered up to the largest given part."""
    items = tables.table(spark, sf_dir, "part").agg(F.max("p_partkey")).first()[0] or 1
    return basketgen.draw_for(tables.table(spark, sf_dir, "orders").select("o_orderkey"), items=items, meanSet=4, meanBasket=10)


@register("q_synth_taxonomy")
def _synth_tax(spark, sf_dir):
    return synth_taxonomy(spark, 8, (5, 5, 5)).items


# --- streams, run to the end of the input and compared with the batch definition ------------------


#: Set while a stream starts. State lies in RocksDB, so a task holds no table of all its keys on the
#: heap. Results in complete mode are whole without another batch once the input has ended.
STREAM_SETTINGS = {"spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"}
ONE_PASS = {"spark.sql.streaming.noDataMicroBatches.enabled": "false"}


def _run(spark, df, mode: str = "append"):
    """The rows of a stream that ran to the end of its input. Tasks write them to files; none is
    sent to the driver. In complete mode a batch replaces the one before."""
    folder = spark.sparkContext.getConf().get("spark.checkpoint.dir") or tempfile.mkdtemp(prefix="stratamine-stream-")
    folder = f"{folder}/s{uuid.uuid4().hex}"
    rows = f"{folder}/rows"

    def put(batch, number: int) -> None:
        batch.write.mode("overwrite").parquet(rows if mode == "complete" else f"{rows}/{number}")

    spark.createDataFrame([], df.schema).write.parquet(rows if mode == "complete" else f"{rows}/none")
    settings = STREAM_SETTINGS | (ONE_PASS if mode == "complete" else {})
    before = {key: spark.conf.get(key, None) for key in settings}
    try:
        for key, value in settings.items():
            spark.conf.set(key, value)
        q = df.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        for key, value in before.items():
            spark.conf.unset(key) if value is None else spark.conf.set(key, value)
    return spark.read.schema(df.schema).option("recursiveFileLookup", True).parquet(rows)


def _events(spark, sf_dir):
    rows = streams.read_events(spark, f"{sf_dir}/events.parquet")
    return rows.select("event_id", "user_id", "ts", "event_type", F.get_json_object("props", "$.k").try_cast("int").alias("k"))


@register("q_stream_tumbling", "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, user_id AS user, CAST(count(DISTINCT event_type) AS BIGINT) AS n FROM events GROUP BY ALL")
def _tumbling(spark, sf_dir):
    rows = streams.tumbling_baskets(_events(spark, sf_dir), item="event_type")
    return _run(spark, rows, "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "user", F.size("items").cast("long").alias("n"))


_SESSIONS = """
WITH gaps AS (
  SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)
), numbered AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM gaps)
SELECT CAST(min(ts) AS TIMESTAMP) AS start, user_id AS "user", CAST(count(DISTINCT event_type) AS BIGINT) AS n FROM numbered GROUP BY user_id, s
"""


@register("q_stream_session", _SESSIONS)
def _session(spark, sf_dir):
    """Complete mode, so that sessions still open at the end of the input are among the result."""
    rows = streams.session_baskets(_events(spark, sf_dir), item="event_type")
    return _run(spark, rows, "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "user", F.size("items").cast("long").alias("n"))


@register("q_stream_dedup", "SELECT count(DISTINCT (user_id, event_type, k)) AS n FROM (SELECT user_id, event_type, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events)")
def _dedup(spark, sf_dir):
    rows = _events(spark, sf_dir).dropDuplicates(["user_id", "event_type", "k"])
    return _run(spark, rows).agg(F.count(F.lit(1)).alias("n"))


@register("q_stream_supports", f"{S.encoded('event', 'user')} SELECT 1 AS lvl, n1 AS code, CAST(count(DISTINCT tid) AS BIGINT) AS n FROM t1 GROUP BY n1 UNION ALL SELECT 2, n2, CAST(count(DISTINCT tid) AS BIGINT) FROM t1 GROUP BY n2 UNION ALL SELECT 3, n3, CAST(count(DISTINCT tid) AS BIGINT) FROM t1 GROUP BY n3")
def _supports(spark, sf_dir):
    tax = W.tax_event(spark, sf_dir)
    rows = _events(spark, sf_dir).withColumn("item", F.xxhash64("event_type", "k")).join(F.broadcast(tax.items), "item")
    found = streams.running_supports(rows.select(F.col("user_id").alias("tid"), "code"), tax)
    return _run(spark, found, "complete").select(F.col("level").alias("lvl"), "code", "n")
