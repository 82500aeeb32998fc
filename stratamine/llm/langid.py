"""Language identification by interpolated Kneser-Ney models of characters, one a language.

Letters are lower-cased and every run of other characters is one blank. A model of order
``ORDER`` is kept as sorted arrays of 64-bit n-gram hashes with a column of log probabilities for
each language, and sorted arrays of context hashes with the log backoff weights. N-grams that no
language has seen back off order by order. The language of least cross-entropy per character wins.

Rejection is calibrated: on labelled documents kept apart from the fit, the excess of a document's
cross-entropy over the mean of its language is measured in standard deviations of its length
(variance s^2 / n + v^2); a document beyond ``SLACK`` times the ``CALIBRATION`` quantile is
rejected.

Fitted on a sample of at most about ``SAMPLE`` labelled documents a language, drawn by hash of
the id; whole texts are used there and in prediction.

Defined results: null texts and texts without a letter are ``und``, score 0, rejected; documents
with a null language or id are never learned from; ties go to the language that sorts first; repeated
rows get equal results; without a labelled document every result is ``und``; extra columns pass
through ``identify``, except that its own result columns are replaced.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import mix64, working_memory

ORDER, SAMPLE = 4, 2000
CALIBRATION, SLACK, LEAST_FENCE = 0.999, 1.5, 8.0
CERTAINTY = 20  # characters that count for the score
AT_ONCE = 400_000
UNKNOWN = "und"
RESULTS = [("lang_pred", "string"), ("score", "double"), ("cross_entropy", "double"), ("rejected", "boolean")]


def letter_map() -> np.ndarray:
    """Each code point's lower-case letter, or a blank."""
    out = np.full(0x110000, 32, np.uint32)
    for i in range(0x110000):
        c = chr(i)
        if c.isalpha():
            low = c.lower()
            out[i] = ord(low) if len(low) == 1 else i
    return out


_maps: list[np.ndarray] = []


def letters_of(text: str) -> np.ndarray:
    """Code points of the text in letters and single blanks, with a blank at both ends."""
    if not _maps:
        _maps.append(letter_map())
    chars = _maps[0][np.frombuffer((" " + text + " ").encode("utf-32-le", "surrogatepass"), np.uint32)]
    keep = np.ones(len(chars), bool)
    keep[1:] = (chars[1:] != 32) | (chars[:-1] != 32)
    return chars[keep]


def _names(chars: np.ndarray, size: int) -> np.ndarray:
    """Hashes of the n-grams of ``size`` characters, by their last character's place less size - 1."""
    n = len(chars) - size + 1
    h = np.full(max(n, 0), np.uint64(size))
    for k in range(size):
        h = h * np.uint64(0x9E3779B97F4A7C15) + chars[k : k + n]
    return mix64(h)


class Model:
    def __init__(self, languages: list[str], grams, backoff, unseen, fences=None):
        self.languages, self.grams, self.backoff, self.unseen = languages, grams, backoff, unseen
        self.fences = fences or {}

    @classmethod
    def fit(cls, counts: dict[str, Counter]) -> "Model":
        """From counts of ``ORDER``-grams by language."""
        languages = sorted(counts)
        alphabet = len({g[-1] for c in counts.values() for g in c}) + 1
        prob: list[list[dict]] = []  # by language and order less 1
        weight: list[list[dict]] = []
        for lang in languages:
            tables = [None] * ORDER
            tables[-1] = counts[lang]
            for k in range(ORDER - 2, -1, -1):  # continuation counts: distinct characters before the gram
                tables[k] = Counter(g[1:] for g in tables[k + 1])
            p, w = [], []
            for k, table in enumerate(tables):
                once, twice = (sum(1 for n in table.values() if n == m) for m in (1, 2))
                d = once / (once + 2 * twice) if once and twice else 0.5
                total, kinds = Counter(), Counter()
                for g, n in table.items():
                    total[g[:-1]] += n
                    kinds[g[:-1]] += 1
                w.append({h: d * kinds[h] / total[h] for h in total})
                lower = (lambda g: 1 / alphabet) if k == 0 else (lambda g, q=p[k - 1]: q[g[1:]])
                p.append({g: (n - d) / total[g[:-1]] + w[k][g[:-1]] * lower(g) for g, n in table.items()})
            prob.append(p), weight.append(w)

        def find(i: int, g: str) -> float:
            k = len(g) - 1
            if g in prob[i][k]:
                return prob[i][k][g]
            return weight[i][k].get(g[:-1], 1.0) * (find(i, g[1:]) if k else 1 / alphabet)

        def table(keys, value):
            keys = sorted(keys)
            if not keys:
                return np.empty(0, np.uint64), np.empty((0, len(languages)), np.float32)
            size = len(keys[0])
            h = _names(np.array([ord(c) for g in keys for c in g], np.uint32), size)[::size] if size else np.zeros(1, np.uint64)
            v = np.array([[math.log(value(i, g)) for i in range(len(languages))] for g in keys], np.float32)
            order = np.argsort(h)
            return h[order], v[order]

        grams = [table({g for p in prob for g in p[k]}, find) for k in range(ORDER)]
        backoff = [table({h for w in weight for h in w[k]}, lambda i, h: weight[i][len(h)].get(h, 1.0)) for k in range(ORDER)]
        return cls(languages, grams, backoff, -math.log(alphabet))

    @staticmethod
    def _look(table, names) -> tuple[np.ndarray, np.ndarray]:
        hashes, values = table
        if not len(hashes):
            return np.zeros(len(names), bool), np.zeros((len(names), values.shape[1]), np.float32)
        at = np.minimum(np.searchsorted(hashes, names), len(hashes) - 1)
        return hashes[at] == names, values[at]

    def _log_probs(self, chars: np.ndarray, at: np.ndarray, order: int) -> np.ndarray:
        """Log probabilities of the characters at ``at`` after the ``order - 1`` before them."""
        names = _names_at(chars, at, order)
        seen, out = self._look(self.grams[order - 1], names)
        miss = np.flatnonzero(~seen)
        if len(miss):
            places = at[miss]
            if order > 1:
                known, weight = self._look(self.backoff[order - 1], _names_at(chars, places - 1, order - 1))
                out[miss] = np.where(known[:, None], weight, 0) + self._log_probs(chars, places, order - 1)
            else:
                known, weight = self.backoff[0]
                out[miss] = (weight[0] if len(known) else 0) + self.unseen
        return out

    def entropies(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Cross-entropy of each text under each language, and its number of letters and blanks scored."""
        out, sizes = np.zeros((len(texts), len(self.languages))), np.zeros(len(texts), np.int64)
        group: list[tuple[int, np.ndarray]] = []

        def score() -> None:
            starts = np.cumsum([0, *(len(c) for _, c in group)])
            chars = np.concatenate([c for _, c in group])
            at = np.concatenate([np.arange(s + ORDER - 1, e) for s, e in zip(starts, starts[1:])])
            sums = np.zeros((len(at) + 1, len(self.languages)))
            np.cumsum(self._log_probs(chars, at, ORDER), axis=0, dtype=np.float64, out=sums[1:])
            ends = np.cumsum([0, *(len(c) - ORDER + 1 for _, c in group)])
            for (i, c), a, b in zip(group, ends, ends[1:]):
                out[i] -= sums[b] - sums[a]
                sizes[i] += b - a
            group.clear()

        held = 0
        for i, text in enumerate(texts):
            chars = letters_of(text) if text else np.empty(0, np.uint32)
            if not (chars != 32).any():
                continue
            chars = np.concatenate([np.full(ORDER - 2, 32, np.uint32), chars])
            for lo in range(0, len(chars) - ORDER + 1, AT_ONCE):  # long texts in parts that share a context
                group.append((i, chars[lo : lo + AT_ONCE + ORDER - 1]))
                held += len(group[-1][1])
                if held >= AT_ONCE:
                    score()
                    held = 0
        if group:
            score()
        return out / np.maximum(sizes, 1)[:, None], sizes

    def excess(self, lang: int, entropy: float, size: int) -> float:
        mean, s, v = self.fences[lang]
        return (entropy - mean) / math.sqrt(s * s / max(size, 1) + v * v)

    def predict(self, texts: list[str | None]) -> list[tuple[str, float, float | None, bool]]:
        if not self.languages:
            return [(UNKNOWN, 0.0, None, True)] * len(texts)
        entropy, size = self.entropies(texts)
        best = entropy.argmin(axis=1)
        out = []
        for i, lang in enumerate(best.tolist()):
            if not size[i]:
                out.append((UNKNOWN, 0.0, None, True))
                continue
            odds = np.exp(-(entropy[i] - entropy[i, lang]) * min(size[i], CERTAINTY))
            far = self.fences and self.excess(lang, entropy[i, lang], int(size[i])) > self.fences[-1]
            out.append((self.languages[lang], float(1 / odds.sum()), float(entropy[i, lang]), bool(far)))
        return out


def _names_at(chars: np.ndarray, last: np.ndarray, size: int) -> np.ndarray:
    h = np.full(len(last), np.uint64(size))
    for k in range(size - 1, -1, -1):
        h = h * np.uint64(0x9E3779B97F4A7C15) + chars[last - k]
    return mix64(h)


def learnable(id_col: str = "doc_id") -> Column:
    """Documents to learn from: CRC-32 of the id as text, modulo 3, is not 1."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 3 != 1, F.lit(False))


def fit(docs: DataFrame, may_learn: Column, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample: int = SAMPLE) -> Model:
    """A calibrated model. Three quarters of the sample count n-grams on the executors, the rest
    calibrates; only n-gram counts and one number pair a calibration document reach the driver."""
    rows = docs.select(F.col(id_col).alias("id"), F.col(lang_col).cast("string").alias("lang"), F.col(text_col).cast("string").alias("text"), may_learn.alias("may")).where("may and lang is not null and id is not null")
    sizes = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}  # one row a language
    share = F.lit(0.0)
    for lang, n in sizes.items():
        share = F.when(F.col("lang") == lang, F.lit(min(1.0, sample / n))).otherwise(share)
    draw = F.pmod(F.xxhash64(F.lit(17), F.col("id").cast("string")), F.lit(1 << 40)) / float(1 << 40)
    rows = rows.where((draw < share) & F.col("text").isNotNull()).withColumn("fit", F.pmod(F.xxhash64(F.lit(29), F.col("id").cast("string")), F.lit(4)) != 0)

    def count(batches):
        found: dict[str, Counter] = defaultdict(Counter)
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                chars = letters_of(text)
                if (chars != 32).any():
                    s = " " * (ORDER - 2) + chars.tobytes().decode("utf-32-le", "surrogatepass")
                    found[lang].update(s[i : i + ORDER] for i in range(len(s) - ORDER + 1))
        for lang, c in found.items():
            yield pa.RecordBatch.from_pydict({"lang": [lang] * len(c), "gram": list(c), "n": pa.array(c.values(), pa.int64())})

    grams = rows.where("fit").select("lang", "text").mapInArrow(count, "lang string, gram string, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    counts: dict[str, Counter] = defaultdict(Counter)
    for r in grams.collect():  # bounded by the sample
        counts[r["lang"]][r["gram"]] = r["n"]
    model = Model.fit(counts) if counts else Model([], [], [], 0.0)
    if not counts:
        return model
    given = docs.sparkSession.sparkContext.broadcast(model)

    def measure(batches):
        m = given.value
        for batch in batches:
            entropy, size = m.entropies(batch.column(1).to_pylist())
            said = batch.column(0).to_pylist()
            mine = [i for i, lang in enumerate(said) if lang in m.languages and size[i]]
            at = [m.languages.index(said[i]) for i in mine]
            yield pa.RecordBatch.from_pydict({"lang": pa.array(at, pa.int32()), "entropy": pa.array([entropy[i, j] for i, j in zip(mine, at)], pa.float64()), "size": pa.array([int(size[i]) for i in mine], pa.int64())})

    seen = rows.where("not fit").select("lang", "text").mapInArrow(measure, "lang int, entropy double, size long").toPandas()
    fences: dict[int, tuple] = {}
    for lang in range(len(model.languages)):
        part = seen[seen["lang"] == lang] if (seen["lang"] == lang).any() else seen
        if not len(part):
            return model
        mean = float(np.average(part["entropy"], weights=part["size"]))
        s = math.sqrt(float(np.median((part["entropy"] - mean) ** 2 * part["size"])) / 0.455) + 1e-6
        fences[lang] = mean, s, 0.02 * mean
    model.fences = fences
    apart = [model.excess(a, e, n) for a, e, n in zip(seen["lang"], seen["entropy"], seen["size"])]
    fences[-1] = max(LEAST_FENCE, SLACK * float(np.quantile(apart, CALIBRATION)))
    return model


def identify(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """``docs`` with ``lang_pred, score, cross_entropy, rejected``; the text is the only input."""
    given = docs.sparkSession.sparkContext.broadcast(model)
    names = [c for c in docs.columns if c not in {n for n, _ in RESULTS}]
    text_at = names.index(text_col)

    def run(batches):
        m = given.value
        with working_memory():
            for batch in batches:
                for at in range(0, batch.num_rows, 500):
                    part = batch.slice(at, 500)
                    got = m.predict(part.column(text_at).cast(pa.string()).to_pylist())
                    cols = [pa.array([g[j] for g in got], {"string": pa.string(), "double": pa.float64(), "boolean": pa.bool_()}[kind]) for j, (_, kind) in enumerate(RESULTS)]
                    yield pa.RecordBatch.from_arrays([*part.columns, *cols], [*names, *(n for n, _ in RESULTS)])

    fields = {f.name: f.dataType.simpleString() for f in docs.schema.fields}
    schema = ", ".join([*(f"`{n}` {fields[n]}" for n in names), *(f"{n} {kind}" for n, kind in RESULTS)])
    return docs.select(*(F.col(f"`{n}`") for n in names)).mapInArrow(run, schema)
