"""Exact top-k search by inner product: tiles of query blocks against shards of candidates,
partial selection in each tile, tree merging of the per-query lists.

Vectors are packed into blocks where they are read, without a shuffle. Query blocks and
candidate blocks meet on a grid of A x B cells (each query block goes to B cells of its row,
each candidate block to A cells of its column), so the traffic is |Q|*B + |C|*A blocks and no
side is broadcast or collected. A tile is one matrix product.

Defined results: null vectors, vectors with a null or non-finite component, and rows without an
id take no part; vectors of different lengths are never compared; a repeated row is another
candidate, but as a query it asks once; an id with several different vectors is several
candidates, and its lists merge if it is a query; every row that carries the query's own id is left out of its list; ties go to the
smaller id; an empty table gives an empty result; other columns are ignored. Scores beyond a
long are clamped to its range.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import partitions

BLOCK = "dim int, tag long, size int, ids binary, cells binary, wide boolean"
QUERY_BLOCK, SHARD_BLOCK = 1024, 4096
FAN_IN = 8


def _pack(limit: int, scale: float):
    """Arrow batches of (id, vector) -> blocks of up to ``limit`` rows, sorted by id."""

    def emit(dim, ids, mat):
        rows = np.lexsort([*mat.T[::-1], ids]) if dim else np.argsort(ids, kind="stable")
        ids, mat = ids[rows], mat[rows]
        for at in range(0, len(ids), limit):
            i, m = ids[at : at + limit], mat[at : at + limit]
            wide = bool(m.size) and bool(np.abs(m).max() >= 1 << 24)
            tag = int(np.bitwise_xor.reduce(i * np.int64(0x9E3779B1) + np.int64(dim)))
            yield (dim, tag, len(i), i.tobytes(), m.astype(np.float64 if wide else np.float32).tobytes(), wide)

    def run(batches):
        held: dict[int, list] = {}
        kind = pa.schema([("dim", pa.int32()), ("tag", pa.int64()), ("size", pa.int32()), ("ids", pa.binary()), ("cells", pa.binary()), ("wide", pa.bool_())])

        def out(rows):
            return pa.RecordBatch.from_pylist([dict(zip(kind.names, r)) for r in rows], schema=kind)

        for batch in batches:
            batch = batch.filter(pa.compute.and_(batch.column(0).is_valid(), batch.column(1).is_valid()))
            if not batch.num_rows:
                continue
            lists = batch.column(1)
            ids = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            size = np.asarray(pa.compute.list_value_length(lists)).astype(np.int64)
            flat = lists.flatten()
            values = flat.to_numpy(zero_copy_only=False).astype(np.float64)
            start = np.concatenate([[0], np.cumsum(size)])
            bad = ~np.isfinite(values)
            good = np.diff(np.concatenate([[0], np.cumsum(bad)])[start]) == 0
            values = np.floor(values * scale)
            for dim in np.unique(size[good]).tolist():
                mine = np.flatnonzero(good & (size == dim))
                mat = values[start[mine][:, None] + np.arange(dim)]
                parts = held.setdefault(dim, [[], [], 0])
                parts[0].append(ids[mine]), parts[1].append(mat)
                parts[2] += len(mine)
                if parts[2] >= limit:
                    yield out(emit(dim, np.concatenate(parts[0]), np.concatenate(parts[1])))
                    held[dim] = [[], [], 0]
        for dim, (i, m, n) in held.items():
            if n:
                yield out(emit(dim, np.concatenate(i), np.concatenate(m)))

    return run


def _tile_scores(q: np.ndarray, c: np.ndarray, room: int) -> np.ndarray:
    """Inner products, exact: in the narrowest arithmetic that holds products times ``room``."""
    bound = float(np.abs(q).max(initial=0)) * float(np.abs(c).max(initial=0)) * max(q.shape[1], 1)
    if bound < 1 << 24:
        return (q.astype(np.float32) @ c.astype(np.float32).T).astype(np.float64)
    if bound * room < 1 << 52:
        return q.astype(np.float64) @ c.astype(np.float64).T
    exact = np.array([[int(x) for x in row] for row in q], dtype=object).reshape(q.shape)
    other = np.array([[int(x) for x in row] for row in c], dtype=object).reshape(c.shape)
    return exact @ other.T if q.shape[1] else np.zeros((len(q), len(c)), dtype=object)


def _search(k: int):
    lists = pa.list_(pa.struct([("cost", pa.int64()), ("vec_id", pa.int64())]))

    def tile(row):
        dim, n, m = row["dim"], row["q_size"], row["size"]
        qi, ci = np.frombuffer(row["q_ids"], np.int64), np.frombuffer(row["ids"], np.int64)
        q = np.frombuffer(row["q_cells"], np.float64 if row["q_wide"] else np.float32).reshape(n, dim)
        c = np.frombuffer(row["cells"], np.float64 if row["wide"] else np.float32).reshape(m, dim)
        score = _tile_scores(q, c, m)
        # One number orders by score, then by smaller id: candidates stand sorted by id.
        order = score * m + (m - 1 - np.arange(m))
        lo, hi = np.searchsorted(ci, qi, "left"), np.searchsorted(ci, qi, "right")
        own = np.zeros(score.shape, bool)
        for r in np.flatnonzero(hi > lo):
            own[r, lo[r] : hi[r]] = True
        if score.dtype == object:
            for r in range(n):
                best = sorted((j for j in range(m) if not own[r, j]), key=lambda j: -order[r, j])[:k]
                yield int(qi[r]), np.array([-max(min(score[r, j], 2**63 - 1), 1 - 2**63) for j in best], np.int64), ci[best]
            return
        order[own] = -np.inf
        take = np.argpartition(-order, k - 1, axis=1)[:, :k] if m > k else np.broadcast_to(np.arange(m), (n, m))
        chosen = np.take_along_axis(order, take, 1)
        rank = np.argsort(-chosen, axis=1)
        take, chosen = np.take_along_axis(take, rank, 1), np.take_along_axis(chosen, rank, 1)
        for r in range(n):
            t = take[r][np.isfinite(chosen[r])]
            yield int(qi[r]), -score[r, t].astype(np.int64), ci[t]

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1).to_pylist()[0]
                found = list(tile(row))
                if not found:
                    continue
                offsets = np.cumsum([0, *(len(f[1]) for f in found)]).astype(np.int32)
                pairs = pa.StructArray.from_arrays([pa.array(np.concatenate([f[1] for f in found])), pa.array(np.concatenate([f[2] for f in found]))], ["cost", "vec_id"])
                yield pa.RecordBatch.from_arrays([pa.array([f[0] for f in found], pa.int64()), pa.array([row["shard"]] * len(found), pa.int32()), pa.ListArray.from_arrays(pa.array(offsets), pairs).cast(lists)], ["query_id", "shard", "top"])

    return run


def exact_topk(vectors: DataFrame, is_query: Column, id_col: str, vec_col: str, k: int = 20, scale: float = 64.0, grid: tuple[int, int] | None = None) -> DataFrame:
    """``query_id, rank, vec_id, score``: the ``k`` candidates of largest integer inner product
    for each row that ``is_query`` picks. Components are ``floor(scale * x)``."""
    spark = vectors.sparkSession
    if grid is None:
        n = partitions(spark)
        rows = max(1, math.isqrt(n // 20))
        grid = rows, max(1, -(-n // rows))
    a, b = grid
    cols = [F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec")]
    shards = vectors.select(*cols).mapInArrow(_pack(SHARD_BLOCK, scale), BLOCK)
    asked = vectors.where(is_query).select(*cols).distinct().mapInArrow(_pack(QUERY_BLOCK, scale), BLOCK)
    shards = shards.withColumn("shard", F.pmod(F.xxhash64("tag", "size"), F.lit(b)).cast("int"))
    shards = shards.withColumn("cell", F.explode(F.sequence(F.lit(0), F.lit(a - 1)))).withColumn("cell", F.col("cell") * b + F.col("shard"))
    asked = asked.select("dim", *(F.col(c).alias(f"q_{c}") for c in ("tag", "size", "ids", "cells", "wide")))
    asked = asked.withColumn("line", F.pmod(F.xxhash64("q_tag", "q_size"), F.lit(a)).cast("int"))
    asked = asked.withColumn("cell", F.explode(F.sequence(F.lit(0), F.lit(b - 1)))).withColumn("cell", F.col("line") * b + F.col("cell"))
    tiles = asked.drop("q_tag", "line").join(shards.drop("tag"), ["cell", "dim"])
    lists = tiles.mapInArrow(_search(k), "query_id long, shard int, top array<struct<cost: long, vec_id: long>>")

    def merged(df, *by):
        best = F.slice(F.array_sort(F.flatten(F.collect_list("top"))), 1, k)
        return df.groupBy("query_id", *by).agg(best.alias("top"))

    lists = merged(lists, F.floor(F.col("shard") / FAN_IN).alias("shard"))
    lists = merged(lists, F.floor(F.col("shard") / FAN_IN).alias("shard"))
    final = merged(lists).select("query_id", F.posexplode("top").alias("at", "hit"))
    return final.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("hit.vec_id").alias("vec_id"), (-F.col("hit.cost")).alias("score"))
