"""Toxicity by cumulative-link ordinal regression on sparse words.

Severity has the grades 0 (not toxic) to ``GRADES`` - 1. Labels only say toxic or not, so the
labelled toxic documents are graded by how dense their abuse is, in thirds: the share of their
running words that are marker words, whose smoothed log odds of being in a toxic document exceed
``MARKER``. The model sees only which words a document holds, not how often. It is
P(grade >= k) = logistic(w.x - c_k) with increasing cuts c_k and one weight vector for all of
them; x marks the words a document holds. The expected severity is the sum of P(grade >= k).

Fitted in one task on at most ``SAMPLE`` labelled documents, drawn by hash of the id (the bound is
a parameter); the model (at most ``WORDS`` words) is broadcast, and every whole text is scored.

Defined results: null and empty texts have no words and score by the cuts alone; labels that are
null or repeat (the largest counts) do no harm; labels without a document are skipped; repeated
rows get equal results; without a toxic label, or without any label, every severity is 0; extra
columns pass through ``score``, except that its result columns are replaced.
"""

from __future__ import annotations

import json
import math
import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

GRADES, SAMPLE, WORDS, MARKER = 4, 6000, 50_000, 1.5
LEAST_DOCS, SIGNIFICANT, RIDGE, ROUNDS, RATE = 4, 3.0, 0.3, 600, 0.5
CUT, FALSE_SHARE = 0.5, 0.001
RESULTS = [("severity", "double"), ("p_toxic", "double"), ("grade", "int"), ("toxic_pred", "boolean")]
WORD, CALL = re.compile(r"[^\W\d_]+"), re.compile("!!+")


def counts_of(text: str | None) -> Counter:
    """Words, and two marks of tone that no word can be: runs of exclamation marks, and shouting,
    counted for each capitalised word where these are a third of the words or more."""
    words = WORD.findall(text or "")
    found = Counter(w.lower() for w in words)
    if calls := len(CALL.findall(text or "")):
        found["!!"] = calls
    shouted = sum(len(w) > 1 and w.isupper() for w in words)
    if words and 3 * shouted >= len(words):
        found["SHOUT"] = shouted
    return found


def words_of(text: str | None) -> set[str]:
    return set(counts_of(text))


def logistic(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * x))


class Grader:
    """Weights of words, the cuts, and the chance from which on a text counts as toxic."""

    def __init__(self, weights: dict[str, float], cuts: list[float], least: float = CUT):
        self.weights, self.cuts, self.least = weights, np.array(cuts), least
        self.known = frozenset(weights)

    def score(self, text: str | None) -> tuple[float, float, int, bool]:
        if not len(self.cuts):
            return 0.0, 0.0, 0, False
        x = sum(self.weights[w] for w in words_of(text) & self.known)
        p = logistic(x - self.cuts)
        toxic = bool(p[0] >= self.least)
        return float(p.sum()), float(p[0]), max(int(toxic), int((p >= CUT).sum())), toxic


def fit_rows(texts: list[dict[str, int]], toxic: list[int]) -> Grader:
    """The model from the words of each text, with their numbers, and labels."""
    y = np.array(toxic)
    if not len(y) or not y.any() or y.all():
        return Grader({}, [])
    held, held_toxic = Counter(), Counter()
    for words, t in zip(texts, toxic):
        held.update(words)
        if t:
            held_toxic.update(words)
    vocabulary = [w for w, n in sorted(held.items(), key=lambda x: (-x[1], x[0])) if n >= LEAST_DOCS][:WORDS]
    at = {w: i for i, w in enumerate(vocabulary)}
    n1, n0 = y.sum(), len(y) - y.sum()
    a = np.array([held_toxic[w] for w in vocabulary], float)
    b = np.array([held[w] for w in vocabulary]) - a
    odds = np.log((a + 0.5) / (n1 + 1)) - np.log((b + 0.5) / (n0 + 1))
    # Words that tell toxic from other documents by chance alone only blur the weights, and words
    # that toxic documents hold less often only tell that those are short.
    telling = np.flatnonzero((odds > 0) & (odds > SIGNIFICANT * np.sqrt(1 / (a + 0.5) + 1 / (b + 0.5))))
    vocabulary, odds, a = [vocabulary[i] for i in telling], odds[telling], a[telling]
    at = {w: i for i, w in enumerate(vocabulary)}
    marker = (odds > MARKER) & (a >= LEAST_DOCS)
    rows, cols, times = [], [], []
    for r, words in enumerate(texts):
        mine = [at[w] for w in words if w in at]
        rows += [r] * len(mine)
        cols += mine
        times += [words[w] for w in words if w in at]
    rows, cols = np.array(rows, np.int64), np.array(cols, np.int64)
    mass = np.bincount(rows, marker[cols] * np.array(times, float), len(y)) / np.array([max(sum(words.values()), 1) for words in texts])
    thirds = np.quantile(mass[y > 0], [1 / 3, 2 / 3])
    grade = np.where(y > 0, 1 + (mass[:, None] > thirds).sum(axis=1), 0)

    top = GRADES - 1
    w, cuts = np.zeros(len(vocabulary)), np.log((1 - (s := np.clip([(grade > k).mean() for k in range(top)], 1e-4, 1 - 1e-4))) / s)
    w_sum, c_sum = np.full(len(w), 1e-8), np.full(top, 1e-8)
    over = grade[:, None] > np.arange(top)  # whether the grade lies over each cut
    for _ in range(ROUNDS):
        x = np.bincount(rows, w[cols], len(y))
        p = logistic(x[:, None] - cuts)
        # P(grade) is a difference of neighbouring terms; its log-likelihood gives these slopes.
        full = np.concatenate([np.ones((len(y), 1)), p, np.zeros((len(y), 1))], axis=1)
        slope = full * (1 - full)
        here = np.arange(len(y))
        chance = np.maximum(full[here, grade] - full[here, grade + 1], 1e-9)
        upper, lower = slope[here, grade] / chance, slope[here, grade + 1] / chance
        g_x = upper - lower
        g_c = np.zeros(top)
        np.add.at(g_c, grade[over[:, 0]] - 1, -upper[over[:, 0]])
        np.add.at(g_c, grade[grade < top], lower[grade < top])
        g_w = np.bincount(cols, g_x[rows], len(w)) - RIDGE * w
        w_sum += g_w**2
        c_sum += g_c**2
        w += RATE * g_w / np.sqrt(w_sum)
        cuts += RATE * g_c / np.sqrt(c_sum)
        cuts = np.maximum.accumulate(cuts + 1e-6 * np.arange(top))
    # Toxic documents are few, so half is too much to ask: the least chance that at most
    # ``FALSE_SHARE`` of the clean documents reach.
    chance = logistic(np.bincount(rows, w[cols], len(y)) - cuts[0])
    clean = np.sort(chance[y == 0])
    least = min(CUT, float(clean[math.ceil((1 - FALSE_SHARE) * len(clean)) - 1]) + 1e-6)
    useful = np.abs(w) > 1e-3
    return Grader({vocabulary[i]: float(w[i]) for i in np.flatnonzero(useful)}, cuts.tolist(), least)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample: int = SAMPLE) -> Grader:
    """Fits on at most ``sample`` labelled documents. The labels' ids are broadcast (bounded)."""
    wanted = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("toxic")).where("id is not null and toxic is not null")
    wanted = wanted.groupBy("id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64(F.lit(5), "id"), "id").limit(sample)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).join(F.broadcast(wanted), "id")

    def split(batches):
        for batch in batches:
            found = [sorted(counts_of(t).items()) for t in batch.column(1).to_pylist()]
            words, times = pa.array([[w for w, _ in f] for f in found], pa.list_(pa.string())), pa.array([[n for _, n in f] for f in found], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array([0] * batch.num_rows, pa.int32()), batch.column(0).cast(pa.string()), batch.column(2).cast(pa.int32()), words, times], ["one", "id", "toxic", "words", "times"])

    def train(rows):
        import pandas as pd

        rows = rows.sort_values("id").drop_duplicates("id")  # repeated rows count once
        m = fit_rows([dict(zip(w, n.tolist())) for w, n in zip(rows["words"], rows["times"])], rows["toxic"].tolist())
        return pd.DataFrame({"model": [json.dumps([m.weights, m.cuts.tolist(), m.least])]})

    found = rows.select("id", "text", "toxic").mapInArrow(split, "one int, id string, toxic int, words array<string>, times array<int>").groupBy("one").applyInPandas(train, "model string").collect()
    return Grader(*json.loads(found[0]["model"])) if found else Grader({}, [])


def score(docs: DataFrame, model: Grader, text_col: str = "text") -> DataFrame:
    """``docs`` with ``severity`` (expected grade), ``p_toxic``, ``grade`` and ``toxic_pred``."""
    given = docs.sparkSession.sparkContext.broadcast(model)
    names = [c for c in docs.columns if c not in {n for n, _ in RESULTS}]
    text_at = names.index(text_col)

    def run(batches):
        m = given.value
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                got = [m.score(t) for t in part.column(text_at).cast(pa.string()).to_pylist()]
                cols = [pa.array([g[j] for g in got], {"double": pa.float64(), "int": pa.int32(), "boolean": pa.bool_()}[kind]) for j, (_, kind) in enumerate(RESULTS)]
                yield pa.RecordBatch.from_arrays([*part.columns, *cols], [*names, *(n for n, _ in RESULTS)])

    fields = {f.name: f.dataType.simpleString() for f in docs.schema.fields}
    schema = ", ".join([*(f"`{n}` {fields[n]}" for n in names), *(f"{n} {kind}" for n, kind in RESULTS)])
    return docs.select(*(F.col(f"`{n}`") for n in names)).mapInArrow(run, schema)
