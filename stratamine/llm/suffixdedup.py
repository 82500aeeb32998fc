"""Removal of repeated passages by bucket-pointer refinement over the suffixes of all documents.

A suffix matters here by its first ``length`` bytes only (its window), so buckets are refined to
that depth and no total order is kept.

1. Initial buckets. Each window goes to the bucket of the leftmost smallest of the q-grams it holds
   (q = length / 8, smallest by name). Neighbouring windows mostly share that place, so a document
   becomes a short list of runs of windows, and equal windows share a bucket and their distance
   to the place. Buckets with one run are done: nothing in them repeats.
2. Refinement. The identifier of a window is made from the q-gram identifiers at its own and at
   the later offsets, joined to depth 2q, 4q and 8q; each step reuses the identifiers of the last.
   The runs of a bucket are sorted apart by the identifiers of their first and last windows, which
   cover the run. Runs in one refined bucket are equal: all their windows repeat.
3. Where a bucket still holds a run that stands alone, its runs (one of each refined bucket) are cut
   into bands of ``BAND`` windows by distance to the place. All windows of a band share a core,
   which is the band's bucket; the same refinement follows. A core seen once retires its band.
4. What is still undecided is refined window by window.

Identifiers are hashes of bytes, so tasks agree on them without exchanging ranks. Buckets are
never gathered in one place: each step is a count by bucket, aggregated before the shuffle, and
joins that Spark can split. A step's table goes once what is made from it is written. Texts are
shuffled only where a filter of fixed size (``FILTER_BITS``) says that their document has something
to look at or to cut.

Defined results: a null text has no bytes and stays null; texts shorter than ``length`` never
match; a repeated row is another document, so all of its windows repeat; matches never cross
documents; other columns pass through. Cleaned text drops the rest of a character that a cut
splits (``kept_sha256`` is of the exact remaining bytes). Existing columns with the names of the
measures are replaced.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import RollingNames, drop_tables, mix64, save_table, working_memory

CHUNK = 1 << 17  # bytes of text handled at once
PLACE = np.uint64((1 << 21) - 1)
BAND = 16
FILTER_BITS = 25
SALTS = 8
KEY = ["__k1", "__k2"]
MEASURES = [("n_bytes", "long"), ("n_removed", "long"), ("n_spans", "long"), ("kept_sha256", "string")]
#: ``start`` is a run's first window; ``tail`` packs the distance from there to its place and its size.
RUN = "__k1 long, __k2 int, bucket long, id_a long, start long, tail int"
WINDOW = "__k1 long, __k2 int, bucket long, id_a long, id_b long, start long, tail int, run long, alone boolean"


def _rollers() -> tuple[RollingNames, RollingNames]:
    return RollingNames(0x2545F4914F6CDD1D, 11), RollingNames(0x5851F42D4C957F2D, 23)


def _smallest(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum over each ``width`` values in a row, by doubling."""
    out, size, n = values, 1, len(values) - width + 1
    while 2 * size <= width:
        out = np.minimum(out[:-size], out[size:])
        size *= 2
    return np.minimum(out[:n], out[width - size : width - size + n])


def _identifiers(roller: RollingNames, sums: np.ndarray, at: np.ndarray, length: int) -> np.ndarray:
    """Bucket identifiers to depth ``length`` of the suffixes at ``at``: q-gram identifiers,
    joined three times with those of the later offset."""
    q = length // 8
    level = [roller.name(sums, at + o, at + o + q) for o in [*(i * q for i in range(7)), length - q]]
    while len(level) > 1:
        level = [mix64(a * np.uint64(0x9E3779B97F4A7C15) ^ b) for a, b in zip(level[::2], level[1::2])]
    return level[0]


def _cover(roller, sums, first, last, length, *more) -> np.ndarray:
    """Identifiers of the bytes from the first to the last window; these must touch."""
    a, b = _identifiers(roller, sums, first, length), _identifiers(roller, sums, last, length)
    out = a * np.uint64(0xD6E8FEB86659FD93) ^ b ^ (last - first).astype(np.uint64)
    for m in more:
        out = mix64(out) ^ m.astype(np.uint64)
    return mix64(out)


def _groups(texts: list[bytes | None], length: int):
    """Lists of (row, offset, bytes) of about ``CHUNK`` bytes: texts of a window or more, long ones
    in parts that overlap so that each window lies in exactly one."""
    group, held = [], 0
    for i, raw in enumerate(texts):
        n = len(raw or b"")
        for at in range(0, n - length + 1, CHUNK):
            group.append((i, at, raw[at : at + CHUNK + length - 1]))
            held += len(group[-1][2])
            if held >= CHUNK:
                yield group
                group, held = [], 0
    if group:
        yield group


def _runs(group, length: int, roller):
    """``(row, bucket, id_a, start, distance, size)`` arrays of the runs of a group."""
    data = np.frombuffer(b"".join(g[2] for g in group), np.uint8)
    sizes = np.array([len(g[2]) for g in group])
    begins = np.cumsum(sizes) - sizes
    sums = roller.sums(data)
    q = length // 8
    grams = roller.windows(sums, q)
    # The low bits hold the place, so the leftmost of equal q-grams counts and no run holds a window twice.
    least = _smallest(grams & ~PLACE | np.arange(len(grams), dtype=np.uint64), length - q + 1)
    part = np.repeat(np.arange(len(group)), sizes - length + 1)
    at = np.arange(len(part)) + np.repeat((length - 1) * np.arange(len(group)), sizes - length + 1)
    least = least[at]
    first = np.flatnonzero(np.concatenate([[True], (least[1:] != least[:-1]) | (part[1:] != part[:-1])]))
    last = np.concatenate([first[1:], [len(at)]]) - 1
    place = (least[first] & PLACE).astype(np.int64)
    part, a, b = part[first], at[first], at[last]
    start = a - begins[part] + np.array([g[1] for g in group])[part]
    return np.array([g[0] for g in group])[part], grams[place], _cover(roller, sums, a, b, length), start, place - a, b - a + 1


def _tail(distance: np.ndarray, size: np.ndarray) -> np.ndarray:
    return (distance << 12 | size).astype(np.int32)


def _find_runs(length: int):
    def run(batches):
        roller = _rollers()[0]
        with working_memory():
            yield from found(batches, roller)

    def found(batches, roller):
        for batch in batches:
            k1, k2 = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            for lo in range(0, batch.num_rows, 500):
                for group in _groups(batch.column(2).slice(lo, 500).to_pylist(), length):
                    row, bucket, ids, start, distance, size = _runs(group, length, roller)
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in (k1[lo + row], k2[lo + row], bucket.view(np.int64), ids.view(np.int64), start, _tail(distance, size))], ["__k1", "__k2", "bucket", "id_a", "start", "tail"])

    return run


def _contexts(batches):
    """The bytes of each run that is looked at further: one row a run."""
    for batch in batches:
        at = {n: i for i, n in enumerate(batch.schema.names)}
        for lo in range(0, batch.num_rows, 200):
            part = batch.slice(lo, 200)
            rows = []
            for k1, k2, raw, asked in zip(*(part.column(at[c]).to_pylist() for c in (*KEY, "__raw", "__asked"))):
                rows += [(k1, k2, r["start"], r["tail"], r["alone"], raw[r["start"] : r["start"] + r["bytes"]]) for r in asked]
            if rows:
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.bool_(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], [*KEY, "run", "tail", "alone", "context"])


def _find_windows(length: int, banded: bool):
    """Bands of runs, or single windows of bands, from their bytes."""

    def run(batches):
        rollers = _rollers()
        with working_memory():
            yield from found(batches, rollers)

    def found(batches, rollers):
        for batch in batches:
            for lo in range(0, batch.num_rows, 500):
                part = batch.slice(lo, 500)
                col = {n: part.column(i) for i, n in enumerate(part.schema.names)}
                raw = col["context"].to_pylist()
                data = np.frombuffer(b"".join(raw), np.uint8)
                sizes = np.array([len(r) for r in raw])
                begin = np.cumsum(sizes) - sizes
                k1, k2, start, tail, home, alone = (col[c].to_numpy(zero_copy_only=False) for c in (*KEY, "start", "tail", "run", "alone"))
                distance, size = (tail >> 12).astype(np.int64), (tail & 4095).astype(np.int64)
                # The context begins at the run; distances are from a window to the place.
                here = begin + start - home
                if banded:
                    near, far = distance - size + 1, distance
                    count = far // BAND - near // BAND + 1
                    row = np.repeat(np.arange(len(raw)), count)
                    band = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count) + (near // BAND)[row]
                    low, high = np.maximum(band * BAND, near[row]), np.minimum(band * BAND + BAND - 1, far[row])
                else:
                    row = np.repeat(np.arange(len(raw)), size)
                    low = high = distance[row] - (np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size))
                    band = None
                place = (here + distance)[row]
                first, last = place - high, place - low
                sums = [r.sums(data) for r in rollers]
                ids = [_cover(r, s, first, last, length, low, high) if banded else _identifiers(r, s, first, length) for r, s in zip(rollers, sums)]
                # Bytes that every window of the whole band holds.
                bucket = mix64(rollers[0].name(sums[0], place - band * BAND, place - band * BAND - BAND + 1 + length) ^ band.astype(np.uint64)) if banded else np.zeros(len(row), np.uint64)
                offset = start[row] + distance[row] - high
                cols = (k1[row], k2[row], bucket.view(np.int64), ids[0].view(np.int64), ids[1].view(np.int64), offset, _tail(high, high - low + 1), home[row], alone[row])
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], [x.split()[0] for x in WINDOW.split(", ")])

    return run


def _semi(rows: DataFrame, keys: DataFrame, on: list[str]) -> DataFrame:
    """Semi-join with distinct ``keys``, each dealt to ``SALTS`` tasks: one key may hold a third of the rows."""
    keys = keys.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salted = rows.withColumn("salt", F.pmod(F.xxhash64(*KEY, "start"), F.lit(SALTS)).cast("int"))
    return salted.join(keys, [*on, "salt"], "left_semi").drop("salt")


def _places(rows: DataFrame) -> DataFrame:
    return rows.select(*KEY, "start", F.col("tail").bitwiseAND(4095).alias("size"))


def _refine(rows: DataFrame, ids: list[str], place: list[str]) -> tuple[DataFrame, DataFrame, DataFrame]:
    """One round over ``bucket`` and ``ids``, saved tables: the windows of rows (``alone`` ones) whose
    refined bucket holds others, saved, and, where a bucket of several rows still has one that stands
    alone, one row of each of its refined buckets with ``alone`` as found. A row that isn't alone
    stands for two or more. ``rows`` goes; the last table is what the second is read from."""
    spark = rows.sparkSession
    weight = F.sum(F.when(F.col("alone"), 1).otherwise(2)).alias("n")
    refined = save_table(spark, rows.groupBy("bucket", *ids).agg(weight, F.min(F.struct(*place)).alias("one")), "refined")
    equal = save_table(spark, _places(_semi(rows.where("alone"), refined.where("n > 1").select("bucket", *ids), ["bucket", *ids])), "equal")
    drop_tables(rows)
    undecided = refined.groupBy("bucket").agg(F.sum("n").alias("all"), F.min("n").alias("least")).where("`all` > 1 and least = 1").select("bucket")
    asked = _semi(refined.withColumns({k: F.col(f"one.{k}") for k in (*KEY, "start")}), undecided, ["bucket"]).select("one.*", (F.col("n") == 1).alias("alone"))
    return equal, asked, refined


def key_filter(keys: DataFrame):
    """A broadcast bit table of ``2 ** FILTER_BITS`` bits of the keys' hashes, whatever their number."""
    bit = F.pmod(F.xxhash64(*KEY), F.lit(1 << FILTER_BITS))
    words = keys.select(bit.alias("bit")).groupBy(F.floor(F.col("bit") / 32).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(bit % 32 as int))")).alias("bits")).toPandas()
    table = np.zeros(1 << (FILTER_BITS - 5), np.uint32)
    table[words["word"].to_numpy(np.int64)] = words["bits"].to_numpy(np.int64).astype(np.uint32)
    return keys.sparkSession.sparkContext.broadcast(table)


def _bits(table: np.ndarray, batch) -> np.ndarray:
    at = batch.column(batch.schema.names.index("__bit")).to_numpy(zero_copy_only=False)
    return (table[at >> 5] >> (at & 31).astype(np.uint32) & 1).astype(bool)


def _passing(docs: DataFrame, bits) -> DataFrame:
    """Rows that the filter lets through."""

    def run(batches):
        for batch in batches:
            yield batch.filter(pa.array(_bits(bits.value, batch)))

    return docs.mapInArrow(run, docs.schema)


def _spans(found, length: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs of bytes covered by windows at ``found`` = (first starts, numbers of starts)."""
    first, size = found
    order = np.argsort(first, kind="stable")
    lo, hi = first[order], np.maximum.accumulate((first + size + length - 1)[order])
    fresh = np.concatenate([[True], lo[1:] > hi[:-1]])
    ends = np.concatenate([np.flatnonzero(fresh)[1:] - 1, [len(lo) - 1]])
    return lo[fresh], np.minimum(hi[ends], n)


def _clean(length: int, names: list[str], text_name: str, with_text: bool, skip=None):
    """Cuts what was found; with ``skip`` only rows that the filter does not let through."""

    def run(batches):
        for batch in batches:
            if skip is not None:
                batch = batch.filter(pa.array(~_bits(skip.value, batch)))
            at = {n: i for i, n in enumerate(batch.schema.names)}
            for lo in range(0, batch.num_rows, 500):
                part = batch.slice(lo, 500)
                rows, texts = [], []
                for raw, found in zip(part.column(at["__raw"]).to_pylist(), part.column(at["__found"]).to_pylist()):
                    kept, removed, spans = raw or b"", 0, 0
                    if found:
                        a, b = _spans((np.array([x["start"] for x in found]), np.array([x["size"] for x in found])), length, len(kept))
                        pieces, done = [], 0
                        for x, y in zip(a.tolist(), b.tolist()):
                            pieces.append(kept[done:x])
                            done = y
                        pieces.append(kept[done:])
                        kept, removed, spans = b"".join(pieces), int((b - a).sum()), len(a)
                    rows.append((len(raw or b""), removed, spans, hashlib.sha256(kept).hexdigest()))
                    if with_text:
                        texts.append(None if raw is None else kept.decode("utf-8", "ignore"))
                cols = [pa.array(texts, pa.string()) if n == text_name else part.column(at[n]) for n in names]
                cols += [pa.array([r[j] for r in rows], pa.string() if kind == "string" else pa.int64()) for j, (_, kind) in enumerate(MEASURES)]
                yield pa.RecordBatch.from_arrays(cols, [*names, *(m for m, _ in MEASURES)])

    return run


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = 200, with_text: bool = True) -> DataFrame:
    """``docs`` with each byte removed that a repeated string of ``length`` bytes covers, and the
    measures ``n_bytes, n_removed, n_spans, kept_sha256``. Without ``with_text``: id and measures."""
    if not 32 <= length <= 4000:
        raise ValueError("length must be 32 to 4000")
    spark = docs.sparkSession
    others = [c for c in docs.columns if c not in {m for m, _ in MEASURES}] if with_text else [id_col]
    text = F.col(text_col).cast("string")
    # A key of content: repeated ids do no harm, and rows with equal keys have equal results.
    keyed = docs.select(*(F.col(c) for c in others if c != text_col), F.xxhash64(id_col, text).alias("__k1"), F.hash(id_col, text).alias("__k2"), text.cast("binary").alias("__raw"))
    keyed = keyed.withColumn("__bit", F.pmod(F.xxhash64(*KEY), F.lit(1 << FILTER_BITS)))

    # Found twice rather than written: most runs are alone in their bucket and go here.
    runs = keyed.select(*KEY, "__raw").mapInArrow(_find_runs(length), RUN)
    shared = runs.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("bucket")
    runs = save_table(spark, _semi(runs, shared, ["bucket"]).withColumn("alone", F.lit(True)), "shared-runs")
    place = [*KEY, "start", "tail"]
    equal, asked, refined = _refine(runs, ["id_a"], place)

    size = F.col("tail").bitwiseAND(4095)
    asked = save_table(spark, asked.groupBy(*KEY).agg(F.collect_list(F.struct("start", "tail", "alone", (size + (length - 1)).alias("bytes"))).alias("__asked")), "asked")
    drop_tables(refined)
    looked = _passing(keyed.select(*KEY, "__bit", "__raw"), key_filter(asked)).drop("__bit").join(asked, KEY)
    contexts = "__k1 long, __k2 int, run long, tail int, alone boolean, context binary"
    contexts = save_table(spark, looked.dropDuplicates(KEY).mapInArrow(_contexts, contexts), "contexts")
    drop_tables(asked)

    place = [*place, "run"]
    bands = contexts.withColumn("start", F.col("run")).mapInArrow(_find_windows(length, True), WINDOW)
    bands = save_table(spark, bands, "bands")
    equal_bands, asked, refined = _refine(bands, ["id_a", "id_b"], place)

    left = asked.join(contexts.select(*KEY, "run", "context"), [*KEY, "run"])
    windows = save_table(spark, left.mapInArrow(_find_windows(length, False), WINDOW).drop("bucket"), "windows")
    drop_tables(refined, contexts)
    repeated = windows.groupBy("id_a", "id_b").agg(F.sum(F.when(F.col("alone"), 1).otherwise(2)).alias("n")).where("n > 1")
    single = _places(windows.where("alone").join(repeated, ["id_a", "id_b"], "left_semi"))

    found = equal.unionByName(equal_bands).unionByName(single)
    found = save_table(spark, found.groupBy(*KEY).agg(F.collect_list(F.struct("start", "size")).alias("__found")), "found")
    drop_tables(equal, equal_bands, windows)
    cut = key_filter(found)
    touched = _passing(keyed, cut).drop("__bit").join(found, KEY, "left")
    rest = keyed.withColumn("__found", F.lit(None).cast(found.schema["__found"].dataType))
    fields = {f.name: f.dataType.simpleString() for f in docs.schema.fields} | {text_col: "string"}
    schema = ", ".join(f"`{c}` {fields[c]}" for c in others) + ", " + ", ".join(f"{n} {kind}" for n, kind in MEASURES)
    touched = touched.mapInArrow(_clean(length, others, text_col, with_text), schema)
    # One Python worker a task: filter and cleaning are one function here.
    return touched.unionByName(rest.mapInArrow(_clean(length, others, text_col, with_text, cut), schema))
