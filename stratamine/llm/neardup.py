"""Near-duplicate classes: improved consistent weighted sampling over TF-IDF weighted word
shingles, banded, verified by exact weighted Jaccard similarity.

* Shingles are runs of five words (all words, if fewer) of the lower-cased text.
* Weight = term frequency x (1 + idf), where idf = ln(N / df) / ln(N / floor), held to 0..1.
  Document frequencies of all documents are counted in a hashed table of fixed size
  (``TABLE`` counters, merged as a tree), which is broadcast as one byte a counter: its size does
  not depend on the data. What other shingles add to a counter is in the mean (shingles a document
  / ``TABLE``) of the documents, at any number of documents; frequencies under ``DF_FLOOR``, which
  lies above that for documents of up to about 800 shingles, count as the floor.
* Each of ``SAMPLES`` samples picks the shingle of least a, where for weight w
  t = floor(ln w / r + b), ln a = ln c - r (t - b + 1), with r, c ~ Gamma(2, 1) and b uniform;
  the sample is (shingle, t). The draws come from a pool of ``DRAWS`` (r, c, b), picked by hash of
  the shingle and the sample: of n shingles n / ``DRAWS`` share a draw with a given one, and these
  ties go to the smaller hash, so a sample is still the same for equal weighted sets.
* Texts are the nodes, so exact copies are one node. Texts that share a band (``BAND`` samples)
  first meet the band's leader, the text of least hash; verified pairs are joined to classes.
* What is left are bands whose other texts are of several classes. In bands of up to ``SMALL``
  texts all pairs of different classes are compared. Texts of larger bands are joined by their
  prefixes: with shingles in order of document frequency, two texts of similarity 0.8 or more
  must share a shingle of those that begin the first fifth of their weight, and these are the
  rare ones, not the common passage that made the band large. No pair of such a band is lost,
  and texts that only share a template are hardly ever compared.
* Prefixes that many texts share make families. Their texts are dealt to blocks; two blocks that
  share a prefix meet once, with their texts, however many prefixes they share, and all pairs
  across are compared exactly there. What leaves are links that join classes not joined yet, so
  fewer than the classes that met; pairs are not listed.
* A pair of a small band is verified if its weights allow the similarity and its samples agree
  enough. Verified pairs are joined to classes by alternating star contraction, in tables.

Defined results: null texts are alone; equal texts (empty ones too) are one class; texts without
a word match only equal texts; repeated rows are copies; a null id sorts last; other columns are
ignored (``keep_one`` passes them through, whatever their names). ``class_id`` is the least id of
the class.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import RollingNames, drop_tables, mix64, save_table, working_memory

WORDS, SIMILARITY = 5, 0.8
SAMPLES, BAND = 64, 4
STEP = 1024  # shingles drawn for at once
#: Pairs whose samples agree less than this are not verified: over 3 standard deviations below 0.8.
AGREEMENT = 0.6
TABLE, SLICES, DF_FLOOR = 1 << 22, 64, 0.0002
TABLE_SHIFT = np.uint64(64 - 22)
IDF_LEVELS = 32
#: Bands of up to so many texts are compared pair by pair; larger ones are joined by prefixes.
SMALL = 32
#: Texts of a group that one task compares with as many others; larger groups are cut into cells.
BLOCK = 512
#: Shingles of a cell that are multiplied at once.
COLUMNS = 2048
#: Characters of text in a block of the exact verification, about; a cell holds two blocks.
BLOCK_CHARS = 1 << 22
DRAWS = 1 << 16
FAN_IN = 64


class Shingles:
    def __init__(self):
        self.roller = RollingNames(0x2545F4914F6CDD1D, 5)

    def of(self, text: str | None) -> tuple[np.ndarray, np.ndarray]:
        """Distinct shingle names and how often each occurs."""
        flat = " ".join((text or "").lower().split()).encode()
        if not flat:
            return np.empty(0, np.uint64), np.empty(0, np.int64)
        data = np.frombuffer(flat, np.uint8)
        gaps = np.flatnonzero(data == 32)
        first, last = np.concatenate([[0], gaps + 1]), np.concatenate([gaps, [len(data)]])
        size = min(WORDS, len(first))
        names = self.roller.name(self.roller.sums(data), first[: len(first) - size + 1], last[size - 1 :])
        return np.unique(names, return_counts=True)


class Weights:
    """Weights of shingles from the table of idf levels."""

    def __init__(self, levels: bytes):
        self.factor = 1 + np.frombuffer(levels, np.uint8) / IDF_LEVELS

    def factors(self, names: np.ndarray) -> np.ndarray:
        return self.factor[(names >> TABLE_SHIFT).astype(np.int64)]

    def of(self, names: np.ndarray, counts: np.ndarray) -> np.ndarray:
        return counts * self.factors(names)

    def prefix(self, names: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """The shingles, rarest first, from each of which on there is weight enough for a
        similarity of ``SIMILARITY``: texts that alike share one of them."""
        factor = self.factors(names)
        order = np.lexsort((names, -factor))
        weight = (counts * factor)[order]
        left = weight[::-1].cumsum()[::-1]  # weight from each shingle on
        return names[order][left >= SIMILARITY * weight.sum() * (1 - 1e-9)]


class Sampler:
    """Draws by 16 bits of hash from a pool of ``DRAWS`` (r, c, b); the code orders by ln a."""

    LOW, HIGH, BITS = -60.0, 60.0, 24

    def __init__(self, seed: int = 7):
        rng = np.random.Generator(np.random.PCG64(seed))
        self.r, c, self.b = rng.gamma(2, 1, DRAWS), rng.gamma(2, 1, DRAWS), rng.random(DRAWS)
        self.ln_c = np.log(c)
        self.multiply = rng.integers(0, 2**63, SAMPLES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.each = np.arange(SAMPLES)
        self.draw, self.value = (np.empty(SAMPLES * STEP, np.uint64) for _ in range(2))
        self.usual: dict[float, tuple[np.ndarray, np.ndarray]] = {}

    def _table(self, w: float) -> tuple[np.ndarray, np.ndarray]:
        """For one weight: code in the top bits, and t, of every draw."""
        if w not in self.usual:
            if len(self.usual) >= 24:
                self.usual.clear()
            t = np.floor(math.log(w) / self.r + self.b)
            self.usual[w] = self._code(t, self.r, self.ln_c, self.b), t
        return self.usual[w]

    def _code(self, t: np.ndarray, r: np.ndarray, ln_c: np.ndarray, b: np.ndarray) -> np.ndarray:
        ln_a = ln_c - r * (t - b + 1)
        scale = (np.clip(ln_a, self.LOW, self.HIGH) - self.LOW) / (self.HIGH - self.LOW)
        return (scale * ((1 << self.BITS) - 1)).astype(np.uint64) << np.uint64(64 - self.BITS)

    def samples(self, names: np.ndarray, weights: np.ndarray) -> np.ndarray:
        best = np.full(SAMPLES, np.uint64(2**64 - 1))
        taken = np.zeros(SAMPLES)
        middle = len(weights) // 2
        usual = float(np.partition(weights, middle)[middle])
        plain = weights == usual
        for tabled in (True, False):  # most shingles have one weight, whose draws are tabled
            mine = np.flatnonzero(plain if tabled else ~plain)
            for at in range(0, len(mine), STEP):
                some = mine[at : at + STEP]
                part = names[some]
                draw, value = (x[: SAMPLES * len(part)].reshape(SAMPLES, len(part)) for x in (self.draw, self.value))
                np.multiply(part[None, :], self.multiply[:, None], out=draw)
                np.right_shift(draw, np.uint64(48), out=draw)
                at_draw = draw.view(np.int64)
                if tabled:
                    code, t = self._table(usual)
                    code.take(at_draw, out=value, mode="wrap")
                else:
                    r, b = self.r[at_draw], self.b[at_draw]
                    t = np.floor(np.log(weights[some])[None, :] / r + b)
                    value[:] = self._code(t, r, self.ln_c[at_draw], b)
                np.bitwise_or(value, (part >> np.uint64(self.BITS))[None, :], out=value)
                place = value.argmin(axis=1)
                low = value[self.each, place]
                where = np.flatnonzero(low < best)
                best[where] = low[where]
                taken[where] = t[at_draw[where, place[where]]] if tabled else t[where, place[where]]
        taken = taken.astype(np.int64).view(np.uint64)
        shingle = best & np.uint64((1 << (64 - self.BITS)) - 1)
        return mix64(shingle * np.uint64(0x9E3779B97F4A7C15) ^ taken)


def bands_of(samples: np.ndarray) -> np.ndarray:
    """Names of ``BAND`` samples each, side by side."""
    parts = samples.reshape(-1, BAND)
    name = np.arange(1, len(parts) + 1, dtype=np.uint64)
    for k in range(BAND):
        name = mix64(name * np.uint64(0x9E3779B97F4A7C15) ^ parts[:, k])
    return name.view(np.int64)


def marks_of(samples: np.ndarray) -> np.ndarray:
    """A byte of each sample: unequal samples have equal marks once in 256."""
    return (samples & np.uint64(255)).astype(np.uint8).view(np.int8)


def similarity(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Weighted Jaccard similarity of (sorted names, weights)."""
    total = a[1].sum() + b[1].sum()
    _, i, j = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    shared = np.minimum(a[1][i], b[1][j]).sum()
    return float(shared / (total - shared)) if total else 0.0


def document_frequencies(docs: DataFrame, text_col: str) -> tuple[bytes, int]:
    """The table of idf levels over all documents, and their number."""
    spark = docs.sparkSession
    width = TABLE // SLICES

    def count(batches):
        shingles, table, n = Shingles(), np.zeros(TABLE, np.uint32), 0
        with working_memory():
            for batch in batches:
                for text in batch.column(0).to_pylist():
                    names = shingles.of(text)[0]
                    np.add.at(table, (names >> TABLE_SHIFT).astype(np.int64), np.uint32(1))
                    n += 1
        if n:
            yield pa.RecordBatch.from_pydict({"slice": pa.array(range(SLICES), pa.int32()), "part": pa.array([0] * SLICES, pa.int32()), "n": pa.array([n] * SLICES, pa.int64()), "counts": [zlib.compress(table[i * width : (i + 1) * width].astype(np.uint64).tobytes(), 1) for i in range(SLICES)]})

    def add(_, rows):
        import pandas as pd

        total = np.zeros(width, np.uint64)
        for c in rows["counts"]:
            total += np.frombuffer(zlib.decompress(c), np.uint64)
        return pd.DataFrame({"slice": [rows["slice"].iloc[0]], "part": [rows["part"].iloc[0] // FAN_IN], "n": [rows["n"].sum()], "counts": [zlib.compress(total.tobytes(), 1)]})

    kind = "slice int, part int, n long, counts binary"
    texts = docs.select(F.col(text_col).cast("string"))
    parts = texts.mapInArrow(count, kind).withColumn("part", F.spark_partition_id())
    width_now = texts.rdd.getNumPartitions()
    while True:  # a tree: each task adds up to FAN_IN tables of one slice
        group = F.floor(F.col("part") / FAN_IN).cast("int")
        parts = parts.groupBy("slice", group.alias("g")).applyInPandas(lambda key, rows: add(key, rows), kind)
        width_now = -(-width_now // FAN_IN)
        if width_now <= 1:
            break
    rows = parts.collect()  # SLICES rows of fixed size
    counts, n = np.zeros(TABLE, np.float64), max([r["n"] for r in rows], default=0)
    for r in rows:
        counts[r["slice"] * width : (r["slice"] + 1) * width] = np.frombuffer(zlib.decompress(r["counts"]), np.uint64)
    idf = np.log(max(n, 1) / np.clip(counts, max(1.0, DF_FLOOR * n), max(n, 1))) / math.log(1 / DF_FLOOR)
    return np.rint(np.clip(idf, 0, 1) * IDF_LEVELS).astype(np.uint8).tobytes(), n


def _are_stars(links: DataFrame) -> bool:
    """Whether every node has one link to a smaller node or only links to larger ones."""
    ends = links.select(F.col("u").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down"))
    ends = ends.unionByName(links.select(F.col("v").alias("node"), F.lit(0).alias("up"), F.lit(1).alias("down")))
    ends = ends.groupBy("node").agg((F.sum("up") + F.max("down")).alias("ends"))
    return (ends.agg(F.max("ends")).first()[0] or 0) <= 1


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """``node, root`` for every node of the edges: alternating large-star and small-star steps,
    each a minimum by node and a join, until the links are stars round the roots."""
    spark = edges.sparkSession
    now = save_table(spark, edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u != v").distinct(), "links")
    while not _are_stars(now):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u != v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u")
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v")))
        before, now = now, save_table(spark, small.where("u != v").distinct(), "links")
        drop_tables(before)
    roots = now.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("root"))
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)


def _agree(x: Column, y: Column) -> Column:
    """Whether weights and samples of two ``sign`` structs leave a similarity of 0.8 possible."""
    equal = F.aggregate(F.zip_with(x["marks"], y["marks"], lambda i, j: F.when(i == j, 1).otherwise(0)), F.lit(0), lambda n, e: n + e)
    fits = F.least(x["weight"], y["weight"]) >= SIMILARITY * (1 - 1e-9) * F.greatest(x["weight"], y["weight"])
    return F.when(fits, equal).otherwise(0) >= math.ceil(AGREEMENT * SAMPLES)


def _halves(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The 16-byte values of a binary column as two numbers each."""
    flat = np.frombuffer(b"".join(column.to_pylist()), np.uint64).reshape(-1, 2)
    return flat[:, 0], flat[:, 1]


def _equal_marks(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """How many marks each row of ``x`` has in common with each row of ``y``."""
    if len(x) * len(y) <= 1 << 12:
        return (x[:, None, :] == y[None, :, :]).sum(axis=2)
    equal = np.zeros((len(x), len(y)), np.uint8)
    for k in range(SAMPLES):
        equal += x[:, k, None] == y[None, :, k]
    return equal


def _compare_cells(batches):
    """Pairs of each cell that may be alike. Rows come sorted by cell; one that a batch cuts is
    held back until its last row is there."""
    least = math.ceil(AGREEMENT * SAMPLES)
    held = None

    def compare(rows: pa.RecordBatch, starts: np.ndarray) -> pa.RecordBatch:
        node, root, marks, weight, second, mixed, i, j = (rows.column(k) for k in ("node", "root", "marks", "weight", "second", "mixed", "i", "j"))
        r0, r1 = _halves(root)
        marks = marks.flatten().to_numpy(zero_copy_only=False).reshape(-1, SAMPLES)
        weight = weight.to_numpy(zero_copy_only=False)
        second, mixed = (c.to_numpy(zero_copy_only=False) for c in (second, mixed))
        own = ~mixed & (i.to_numpy() == j.to_numpy())
        left, right = [], []
        for a, b in zip(starts[:-1], starts[1:]):
            x = np.arange(a, b) if own[a] else a + np.flatnonzero(~second[a:b])
            y = x if own[a] else a + np.flatnonzero(second[a:b])
            if not len(x) or not len(y):
                continue
            good = _equal_marks(marks[x], marks[y]) >= least
            u, v = (x[k] if n == 0 else y[k] for n, k in enumerate(np.nonzero(good)))
            fits = np.minimum(weight[u], weight[v]) >= SIMILARITY * (1 - 1e-9) * np.maximum(weight[u], weight[v])
            fits &= (r0[u] != r0[v]) | (r1[u] != r1[v])
            if own[a]:
                fits &= u < v
            left.append(u[fits])
            right.append(v[fits])
        none = [np.empty(0, np.int64)]
        return pa.RecordBatch.from_arrays([node.take(pa.array(np.concatenate(side + none))) for side in (left, right)], ["node", "other"])

    for batch in batches:
        if not batch.num_rows:
            continue
        rows = batch if held is None else pa.Table.from_batches([held, batch]).combine_chunks().to_batches()[0]
        cell = [rows.column(k).to_numpy(zero_copy_only=False) for k in ("group", "mixed", "i", "j")]
        new = np.flatnonzero(np.any([c[1:] != c[:-1] for c in cell], axis=0)) + 1
        last = int(new[-1]) if len(new) else 0
        if last:
            yield compare(rows.slice(0, last), np.concatenate([[0], new]))
        held = rows.slice(last)
    if held is not None:
        yield compare(held, np.array([0, held.num_rows]))


def _cross_pairs(rows: DataFrame) -> DataFrame:
    """``a, b``: pairs of nodes of different classes that share a ``group`` and may be alike.

    ``rows`` are ``group, node, root, sign``. Nodes outside a group's largest class are dealt to
    blocks of about ``BLOCK``, those of the largest class too; a cell is a pair of blocks, none
    of them both of the largest class. So no task holds a large group, and rows grow with the
    nodes times the blocks they must meet."""
    spark = rows.sparkSession
    sizes = rows.groupBy("group", "root").agg(F.count(F.lit(1)).alias("n"))
    sizes = sizes.groupBy("group").agg(F.max(F.struct("n", "root")).alias("big"), F.sum("n").alias("all")).where("big.n < `all`")
    blocks = lambda n: F.ceil(n / BLOCK).cast("int")
    sizes = sizes.select("group", F.col("big.root").alias("largest"), blocks(F.col("big.n")).alias("n_in"), blocks(F.col("all") - F.col("big.n")).alias("n_out"))
    dealt = rows.join(sizes, "group").withColumn("inside", F.col("root") == F.col("largest"))
    mine = F.pmod(F.xxhash64("node"), F.when(F.col("inside"), F.col("n_in")).otherwise(F.col("n_out"))).cast("int")
    dealt = dealt.withColumn("block", mine)
    span = lambda n: F.sequence(F.lit(0), n - 1)
    # Cells: (block outside, block inside) and (block outside, later or same block outside).
    met = F.transform(span(F.col("n_out")), lambda i: F.struct(i.alias("i"), F.col("block").alias("j"), F.lit(True).alias("mixed")))
    meets = F.transform(span(F.col("n_in")), lambda j: F.struct(F.col("block").alias("i"), j.alias("j"), F.lit(True).alias("mixed")))
    own = F.transform(span(F.col("n_out")), lambda j: F.struct(F.least(F.col("block"), j).alias("i"), F.greatest(F.col("block"), j).alias("j"), F.lit(False).alias("mixed")))
    cells = dealt.select("group", "node", "root", "sign", "inside", "block", F.explode(F.when(F.col("inside"), met).otherwise(F.concat(meets, own))).alias("cell"))
    side = F.when(F.col("cell.mixed"), F.col("inside")).otherwise(F.col("block") == F.col("cell.j"))
    cells = cells.select("group", "cell.mixed", "cell.i", "cell.j", "node", "root", "sign.marks", "sign.weight", side.alias("second"))
    cells = cells.repartition("group", "mixed", "i", "j").sortWithinPartitions("group", "mixed", "i", "j")
    pairs = cells.mapInArrow(_compare_cells, "node binary, other binary")
    return save_table(spark, pairs.select(F.least("node", "other").alias("a"), F.greatest("node", "other").alias("b")).distinct(), "pairs")


def shared_weights(x: list, y: list, factors) -> np.ndarray:
    """The weight that each of ``x`` shares with each of ``y``, all (names, counts): products of
    0/1 matrices, a column for each shingle and each time it occurs. Weights are multiples of
    1 / ``IDF_LEVELS``, so the sums are exact in any order. Where ``x`` is ``y``, what a text shares
    with itself is not counted in full."""
    sides = []
    for side in (x, y):
        counts = np.concatenate([c for _, c in side])
        owner = np.repeat(np.arange(len(side)), [len(n) for n, _ in side]).repeat(counts)
        time = np.arange(counts.sum()) - np.repeat(counts.cumsum() - counts, counts)
        names = np.concatenate([n for n, _ in side]).repeat(counts)
        sides.append((names, time, owner))
    names, time = (np.concatenate([s[k] for s in sides]) for k in (0, 1))
    column = names if not time.any() else np.where(time == 0, names, mix64(names ^ mix64(time.astype(np.uint64))))
    order, column = np.unique(column, return_inverse=True)
    of_name = np.empty(len(order), np.uint64)
    of_name[column] = names
    cut = len(sides[0][0])
    met = np.bincount(column[:cut], minlength=len(order)), np.bincount(column[cut:], minlength=len(order))
    both = met[0] > 1 if x is y else (met[0] > 0) & (met[1] > 0)  # what only one has is not shared
    place = np.where(both, both.cumsum() - 1, -1)
    weight = factors(of_name[both])
    most = max(c.sum() for side in (x, y) for _, c in side)
    kind = np.float32 if 2 * most * IDF_LEVELS < 1 << 24 else np.float64
    ends = []
    for (_, _, owner), mine in zip(sides, (place[column[:cut]], place[column[cut:]])):
        mine, owner = mine[mine >= 0], owner[mine >= 0]
        sort = np.argsort(mine, kind="stable")
        ends.append((mine[sort], owner[sort]))
    out = np.zeros((len(x), len(y)), kind)
    for low in range(0, len(weight), COLUMNS):
        high = min(low + COLUMNS, len(weight))
        parts = []
        for (mine, owner), n in zip(ends, (len(x), len(y))):
            some = slice(*np.searchsorted(mine, [low, high]))
            part = np.zeros((n, high - low), kind)
            part[owner[some], mine[some] - low] = 1
            parts.append(part)
        parts[0] *= weight[low:high].astype(kind)
        out += parts[0] @ parts[1].T
    return out


def _forest(links: np.ndarray) -> list[tuple[int, int]]:
    """Of rows of two numbers, those that join what the rows before have not."""
    up, kept = {}, []

    def top(u):
        while u in up:
            if up[u] in up:
                up[u] = up[up[u]]
            u = up[u]
        return u

    for u, v in links.tolist():
        a, b = top(u), top(v)
        if a != b:
            up[max(a, b)] = min(a, b)
            kept.append((u, v))
    return kept


def _link_cells(levels):
    """Links between classes that meet in a cell, as few as join them. Rows ``x, y, second, root,
    text`` come sorted by cell."""

    def link(rows: list, own: bool, shingles: Shingles, weights: Weights) -> list:
        sides = [[], []]
        for second, root, text in rows:
            found = shingles.of(text)
            if len(found[0]):
                sides[second].append((root, found))
        if own:
            sides[1] = sides[0]
        if not all(sides):
            return []
        roots, number = np.unique(np.array([r for side in sides for r, _ in side], dtype=object), return_inverse=True)
        number = np.split(number, [len(sides[0])])
        if len(roots) == 1:
            return []
        vectors = [[f for _, f in side] for side in sides]
        if own:
            vectors[1] = vectors[0]
        total = [np.array([weights.of(*f).sum() for f in side]) for side in vectors]
        shared = shared_weights(*vectors, weights.factors).astype(np.float64)
        good = shared / (total[0][:, None] + total[1][None, :] - shared) >= SIMILARITY
        good &= number[0][:, None] != number[1][None, :]
        u, v = np.nonzero(good)
        joined = np.unique(np.sort(np.stack([number[0][u], number[1][v]], axis=1), axis=1), axis=0)
        return [(roots[a], roots[b]) for a, b in _forest(joined)]

    def run(batches):
        shingles, weights = Shingles(), Weights(levels.value)
        cell, rows = None, []
        with working_memory():
            for batch in batches:
                done = []
                for x, y, second, root, text in zip(*(c.to_pylist() for c in batch.columns)):
                    if (x, y) != cell:
                        if rows:
                            done += link(rows, cell[0] == cell[1], shingles, weights)
                        cell, rows = (x, y), []
                    rows.append((second, root, text))
                yield pa.RecordBatch.from_arrays([pa.array([d[k] for d in done], pa.binary()) for k in (0, 1)], ["a", "b"])
            done = link(rows, cell[0] == cell[1], shingles, weights) if rows else []
            yield pa.RecordBatch.from_arrays([pa.array([d[k] for d in done], pa.binary()) for k in (0, 1)], ["a", "b"])

    return run


def _family_links(members: DataFrame, texts: DataFrame, levels) -> DataFrame:
    """``a, b``: links that join the classes of texts which share a ``group`` and are alike.

    ``members`` are ``group, node, root, chars``. The largest group of a node is its family;
    families are cut into blocks, their largest class apart from the rest. Blocks that share a
    group meet in one cell, except two of one class; of groups of up to ``SMALL`` nodes only
    those nodes meet, so that a rare shingle does not bring whole blocks together."""
    spark = members.sparkSession
    sizes = members.groupBy("group", "root").agg(F.count(F.lit(1)).alias("n"))
    sizes = sizes.groupBy("group").agg(F.count(F.lit(1)).alias("classes"), F.sum("n").alias("n")).where("classes > 1").select("group", "n")
    members = save_table(spark, members.join(sizes, "group"), "members")
    placed = members.groupBy("node", "root", "chars").agg(F.max(F.struct("n", "group")).alias("f")).select("node", "root", "chars", F.col("f.group").alias("family"))
    by_root = placed.groupBy("family", "root").agg(F.count(F.lit(1)).alias("n"), F.sum("chars").alias("chars"))
    by_family = by_root.groupBy("family").agg(F.max(F.struct("n", "root", "chars")).alias("big"), F.sum("n").alias("n"), F.sum("chars").alias("chars"))
    cut = lambda n, chars: F.ceil(F.greatest(n / BLOCK, chars / BLOCK_CHARS, F.lit(1))).cast("long")
    by_family = by_family.select("family", F.col("big.root").alias("largest"), cut(F.col("big.n"), F.col("big.chars")).alias("n_in"), cut(F.col("n") - F.col("big.n"), F.col("chars") - F.col("big.chars")).alias("n_out"), (F.col("big.n") > 1).alias("apart"))
    inside = F.col("apart") & (F.col("root") == F.col("largest"))
    block = F.xxhash64("family", inside, F.pmod(F.xxhash64("node"), F.when(inside, F.col("n_in")).otherwise(F.col("n_out"))))
    placed = placed.join(by_family, "family").select("node", "root", block.alias("block"), F.when(inside, F.col("root")).alias("own"))
    placed = save_table(spark, placed, "placed")
    there = save_table(spark, members.select("group", "node", "n").join(placed, "node"), "blocks")

    def meet(mine: DataFrame, few: bool) -> DataFrame:
        other = there.where((F.col("n") <= SMALL) == F.lit(few)).select("group", F.col("block").alias("other"), F.col("own").alias("own_other")).distinct()
        return mine.join(other, "group").where(~F.coalesce(F.col("own") == F.col("own_other"), F.lit(False)))

    cell = lambda: (F.least("block", "other").alias("x"), F.greatest("block", "other").alias("y"), (F.col("block") > F.col("other")).alias("second"))
    few = meet(there.where(F.col("n") <= SMALL), True).select(*cell(), "node", "root")
    many = meet(there.where(F.col("n") > SMALL).select("group", "block", "own").distinct(), False).select("block", "other").distinct()
    many = many.join(placed, "block").select(*cell(), "node", "root")
    need = few.unionByName(many).distinct().join(texts, "node").select("x", "y", "second", "root", "text")
    need = need.repartition("x", "y").sortWithinPartitions("x", "y")
    links = save_table(spark, need.mapInArrow(_link_cells(levels), "a binary, b binary").distinct(), "pairs")
    drop_tables(members, placed, there)
    return links


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, node, class_id, class_rows`` of every row: the text's digest, its class, and the number
    of rows in the class."""
    spark = docs.sparkSession
    text = F.col(text_col).cast("string")
    base = docs.select(F.col(id_col).alias("id"), F.unhex(F.md5(text.cast("binary"))).alias("node"), text.alias("text"))
    levels = spark.sparkContext.broadcast(document_frequencies(base, "text")[0])
    id_type = base.schema["id"].dataType.simpleString()

    def sample(batches):
        shingles, weights, sampler = Shingles(), Weights(levels.value), Sampler()
        none = np.empty(0, np.int64), np.empty(0, np.int8), 0.0

        def signed(text):
            names, counts = shingles.of(text)
            if not len(names):
                return none
            mine = weights.of(names, counts)
            found = sampler.samples(names, mine)
            return bands_of(found), marks_of(found), float(mine.sum())

        with working_memory():
            for batch in batches:
                for at in range(0, batch.num_rows, 500):
                    part = batch.slice(at, 500)
                    got = [signed(t) for t in part.column(2).to_pylist()]
                    cols = [pa.array([g[0] for g in got], pa.list_(pa.int64())), pa.array([g[1] for g in got], pa.list_(pa.int8())), pa.array([g[2] for g in got])]
                    yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *cols], ["id", "node", "bands", "marks", "weight"])

    signed = base.mapInArrow(sample, f"id {id_type}, node binary, bands array<long>, marks array<tinyint>, weight double")
    signed = save_table(spark, signed, "samples")
    nodes = signed.where("node is not null and size(bands) > 0").select("node", "bands", F.struct("marks", "weight").alias("sign"))
    nodes = save_table(spark, nodes.dropDuplicates(["node"]), "nodes")
    signs = nodes.select("node", "sign")

    def verify(batches):
        """Rows of a cell: its texts, each once, then its pairs."""
        shingles, weights = Shingles(), Weights(levels.value)
        cell, known = None, {}
        with working_memory():
            for batch in batches:
                left, right = [], []
                for x, y, a, b, text in zip(*(c.to_pylist() for c in batch.columns)):
                    if (x, y) != cell:
                        cell, known = (x, y), {}
                    if b is None:
                        names, counts = shingles.of(text)
                        known[a] = names, weights.of(names, counts)
                    elif similarity(known[a], known[b]) >= SIMILARITY:
                        left.append(a)
                        right.append(b)
                yield pa.RecordBatch.from_arrays([pa.array(left, pa.binary()), pa.array(right, pa.binary())], ["a", "b"])

    def alike(pairs):
        """The saved ``pairs`` that are similar. Nodes are dealt to blocks of about ``BLOCK_CHARS`` of
        text; a cell is two blocks that some pair joins, and is sent each text it needs once."""
        block = lambda c: F.pmod(F.xxhash64(F.lit(5), c), F.lit(n_blocks)).cast("int")
        pairs = pairs.select(block(F.col("a")).alias("x"), block(F.col("b")).alias("y"), "a", "b")
        need = pairs.select("x", "y", F.col("a").alias("node")).unionByName(pairs.select("x", "y", F.col("b").alias("node"))).distinct()
        need = need.join(texts, "node").select("x", "y", F.col("node").alias("a"), F.lit(None).cast("binary").alias("b"), "text")
        cells = need.unionByName(pairs.withColumn("text", F.lit(None).cast("string"))).repartition("x", "y")
        cells = cells.sortWithinPartitions("x", "y", F.col("b").isNotNull())
        return save_table(spark, cells.mapInArrow(verify, "a binary, b binary"), "alike")

    # Every text of a band against the band's leader.
    bands = nodes.select("node", F.explode("bands").alias("band"))
    order = F.struct(F.xxhash64(F.lit(0), "node").alias("h"), "node")
    lead = bands.groupBy("band").agg(F.min(order).alias("lead"), F.count(F.lit(1)).alias("n")).where("n > 1").select("band", F.col("lead.node").alias("leader"))
    shared = save_table(spark, bands.join(lead, "band"), "shared-bands")
    pairs = shared.where("node != leader").select(F.least("node", "leader").alias("a"), F.greatest("node", "leader").alias("b")).distinct()
    for side in ("a", "b"):
        pairs = pairs.join(signs.select(F.col("node").alias(side), F.col("sign").alias(f"sign_{side}")), side)
    tried = save_table(spark, pairs.where(_agree(F.col("sign_a"), F.col("sign_b"))).select("a", "b"), "pairs")
    needed = shared.select("node").distinct()  # texts that may ever be verified
    texts = base.where("node is not null").select("node", "text").join(needed, "node", "left_semi")
    texts = save_table(spark, texts.dropDuplicates(["node"]), "texts")
    n_blocks = (texts.agg(F.sum(F.length("text"))).first()[0] or 0) // BLOCK_CHARS + 1
    roots = save_table(spark, components(alike(tried)), "roots")

    # The other texts of a band, where they are of several classes.
    rows = shared.where("node != leader").select("band", "node").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    sizes = rows.groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.min("root").alias("low"), F.max("root").alias("high")).where("low != high")
    open_bands = save_table(spark, rows.join(sizes.select("band", "n"), "band"), "open-bands")
    small = open_bands.where(F.col("n") <= SMALL).join(signs, "node").select(F.col("band").alias("group"), "node", "root", "sign")
    more = _cross_pairs(small)

    def prefixes(batches):
        shingles, weights = Shingles(), Weights(levels.value)
        with working_memory():
            for batch in batches:
                for at in range(0, batch.num_rows, 200):
                    part = batch.slice(at, 200)
                    found = [weights.prefix(*shingles.of(t)) for t in part.column(1).to_pylist()]
                    keys = np.repeat(part.column(0).to_numpy(zero_copy_only=False), [len(f) for f in found])
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found).view(np.int64)), pa.array(keys)], ["group", "key"])

    # Rows of two numbers are counted first; nodes join the shingles that several texts begin with.
    # Nodes whose keys clash only make more pairs to compare.
    hot = save_table(spark, open_bands.where(F.col("n") > SMALL).select("node", "root").distinct(), "hot")
    key = F.xxhash64(F.lit(9), "node").alias("key")
    first = texts.join(hot, "node", "left_semi").select(key, "text").mapInArrow(prefixes, "group long, key long")
    first = save_table(spark, first, "prefixes")
    common = first.groupBy("group").agg(F.min("key").alias("low"), F.max("key").alias("high")).where("low != high").select("group")
    known = hot.join(texts.select("node", F.length("text").alias("chars")), "node").select(key, "node", "root", "chars")
    met = first.join(common, "group", "left_semi").join(known, "key").select("group", "node", "root", "chars")
    good = alike(save_table(spark, more.join(tried, ["a", "b"], "left_anti"), "pairs"))

    # Classes of classes.
    for side in ("a", "b"):
        good = good.join(roots.select(F.col("node").alias(side), F.col("root").alias(f"root_{side}")), side, "left").withColumn(side, F.coalesce(f"root_{side}", side))
    good = good.select("a", "b").unionByName(_family_links(met, texts, levels))
    merged = components(good).select(F.col("node").alias("root"), F.col("root").alias("top"))

    # Null texts have no node: each row is its own class.
    rows = signed.select("id", "node").where("node is not null").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    rows = rows.join(merged, "root", "left").select("id", "node", F.coalesce("top", "root").alias("root"))
    rooted = save_table(spark, rows.unionByName(signed.where("node is null").select("id", "node", F.col("node").alias("root"))), "rooted")
    drop_tables(signed, nodes, shared, tried, texts, roots, open_bands, hot, first)
    rows = rooted.where("node is not null")
    classes = rows.groupBy("root").agg(F.min("id").alias("class_id"), F.count(F.lit(1)).alias("class_rows"))
    out = rows.join(classes, "root").select("id", "node", "class_id", "class_rows")
    alone = rooted.where("node is null").select("id", "node", F.col("id").alias("class_id"), F.lit(1).cast("long").alias("class_rows"))
    return out.unionByName(alone)


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each class: the least id (of repeated rows with it, one). Null texts stay."""
    classes = near_duplicates(docs, id_col, text_col)
    heads = classes.where(F.col("node").isNotNull() & F.col("id").eqNullSafe(F.col("class_id"))).select(F.col("id").alias("head"), F.col("node").alias("head_node")).distinct()
    mine = docs.select(F.struct("*").alias("row"), F.col(id_col).alias("id"), F.unhex(F.md5(F.col(text_col).cast("string").cast("binary"))).alias("node"))
    met = mine.where("node is not null").join(heads, F.col("id").eqNullSafe(F.col("head")) & (F.col("node") == F.col("head_node")), "left_semi")
    met = met.dropDuplicates(["id", "node"])
    return met.unionByName(mine.where("node is null")).select("row.*")
