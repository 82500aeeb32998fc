"""Operators against brute force, round trips, held-out accuracy and edge cases."""

import base64
import collections
import hashlib
import random
import re

import pytest
from pyspark.sql import functions as F

from stratamine.llm import bpe, chat, langid, mixing, neardup, quality, suffixdedup, topk, toxicity, warc
from stratamine.llm.common import shared_path, table
from stratamine.llm.queries import vocabulary_path

SF = "/root/testdata/sf0.001"
ODD = [(1, None), (2, ""), (2, ""), (3, "   \n\t"), (4, "one two"), (None, "lone text here"), (5, "x" * 5000), (6, "a b c d e f " * 2000)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i, t, "en", None, 0, 7) for i, t in ODD], "doc_id long, text string, lang string, source string, n_chars long, extra int")


def test_topk(spark):
    rng = random.Random(1)
    rows = [(i % 90, [rng.choice([0.0, 0.25, -0.5, 1.0]) for _ in range(3)]) for i in range(95)]
    rows += rows[20:25] + rows[40:41] + [(200, None), (201, [1.0, None, 2.0]), (202, [float("nan"), 0.0, 0.0]), (203, [1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in topk.exact_topk(df, F.col("vec_id") % 20 == 0, "vec_id", "embedding", k=7).collect()}
    good = [(i, tuple(int(64 * x // 1) for x in v)) for i, v in rows if v and all(x is not None and x == x for x in v)]
    want = {}
    for q in {i for i, _ in good if i % 20 == 0}:
        mine = {v for i, v in good if i == q}
        scores = [(-sum(a * b for a, b in zip(v, w)), j) for v in mine for j, w in good if j != q and len(w) == len(v)]
        for rank, (s, j) in enumerate(sorted(scores)[:7], 1):
            want[q, rank] = j, -s
    assert got == want
    assert topk.exact_topk(df.where("vec_id < 0"), F.lit(True), "vec_id", "embedding").count() == 0


def test_mixing(spark, odd):
    docs = table(spark, SF, "documents")
    mixed = mixing.mix_sources(docs, weights={"src0": 3.0, "src1": 1.0})
    by = {r["source"]: r["count"] for r in mixed.groupBy("source").count().collect()}
    assert set(by) == {"src0", "src1"} and 1.8 < by["src0"] / by["src1"] < 4.5
    again = mixing.mix_sources(docs.repartition(3), weights={"src0": 3.0, "src1": 1.0})
    assert mixed.exceptAll(again).count() == 0
    assert mixing.mix_sources(odd, epochs=200.0).count() == pytest.approx(200 * odd.count(), rel=0.15)
    assert mixing.mix_sources(odd.limit(0)).count() == 0


def test_bpe(spark, odd):
    from stratamine import _tokenizer_assets as P
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(vocabulary_path(), "rb"))}
    known = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    for df in (table(spark, SF, "documents"), odd):
        texts = sorted(t or "" for (t,) in df.select("text").collect())
        want = sorted((len(ids := known.encode_ordinary(t)), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest()) for t in texts)
        got = bpe.encode_documents(df, vocabulary_path(), with_ids=False).collect()
        assert sorted((r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in got) == want
    enc, rng = bpe.BatchEncoder(vocabulary_path()), random.Random(2)
    alphabet = "ab 's'tdre\n\t  éñ日本1２½'ll'vem!?'\r\ń\U0001f600\x1c\x85"
    for _ in range(3000):
        s = "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 25)))
        assert enc.encode(s) == known.encode_ordinary(s)
    p = bpe.PrefixEncoder(enc.vocabulary, b"internationalisation")
    assert p.edit(5, 3, b"xyz") <= len(p.data)
    assert p.ids() == bpe.PrefixEncoder(enc.vocabulary, p.data).ids()
    p.append(b"able")
    assert p.ids() == bpe.PrefixEncoder(enc.vocabulary, p.data).ids()


def test_near_duplicates(spark, odd):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    base = [[word() for _ in range(400)] for _ in range(6)]
    rows = []
    for g, words in enumerate(base):
        for c in range(6):
            copy = list(words)
            if c > 1:
                copy[50 * c] = word()
            rows.append((g * 10 + c, " ".join(copy)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["id"]: r["class_id"] for r in neardup.near_duplicates(df).collect()}
    assert got == {i: i // 10 * 10 for i, _ in rows}
    classes = neardup.near_duplicates(odd).collect()
    assert len(classes) == len(ODD) and sum(r["class_rows"] == 2 for r in classes) == 2
    assert neardup.keep_one(odd).count() == len(ODD) - 1
    assert neardup.near_duplicates(odd.limit(0)).count() == 0


def test_near_duplicates_on_a_template(spark):
    """Pairs of near copies among texts of one template, all a little under the bound to each other."""
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    template, rows = " ".join(word() for _ in range(400)), []
    for g in range(60):
        shared = " ".join(word() for _ in range(28))
        rows += [(2 * g + c, " ".join([template, shared, *(word() for _ in range(24))])) for c in range(2)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    shingles, weights = neardup.Shingles(), neardup.Weights(neardup.document_frequencies(df, "text")[0])
    known = [(names, weights.of(names, counts)) for names, counts in (shingles.of(t) for _, t in rows)]
    alike = {(i, j) for i in range(len(rows)) for j in range(i) if neardup.similarity(known[i], known[j]) >= neardup.SIMILARITY}
    assert alike == {(2 * g + 1, 2 * g) for g in range(60)}
    got = {r["id"]: r["class_id"] for r in neardup.near_duplicates(df).collect()}
    assert got == {i: i // 2 * 2 for i, _ in rows}


def test_quality(spark, odd):
    word = re.compile("[^\x20\x09-\x0d]+")
    for df in (table(spark, SF, "documents"), odd):
        texts = [(r["doc_id"], r["text"] or "") for r in df.collect()]
        want = []
        for i, t in texts:
            w = word.findall(t)
            seen = collections.Counter(zip(w, w[1:], w[2:]))
            again = {j + k for j in range(len(w) - 2) if seen[w[j], w[j + 1], w[j + 2]] > 1 for k in range(3)}
            lines = collections.Counter(x for x in t.split("\n") if word.search(x))
            want.append((i, len(w), sum(map(len, w)), sum(t.count(c) for c in "#*$%&|<>"), sum(n - 1 for n in lines.values()), len(again)))
        got = quality.judge(df)
        names = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
        assert sorted(map(str, map(tuple, got.select(*names).collect()))) == sorted(map(str, want))
    assert quality.filter_documents(odd).count() <= odd.count()
    assert quality.judge(odd.limit(0)).count() == 0


def test_toxicity(spark, odd):
    docs, labels = table(spark, "/root/testdata/sf0.01", "documents"), table(spark, "/root/testdata/sf0.01", "labels")
    model = toxicity.fit(docs, labels.where("doc_id % 4 <> 0"))
    rows = toxicity.score(docs.join(labels.where("doc_id % 4 = 0").select("doc_id", "toxic"), "doc_id"), model).collect()
    assert sum(r["toxic_pred"] == bool(r["toxic"]) for r in rows) / len(rows) > 0.95
    assert toxicity.score(odd, model).count() == len(ODD)
    assert toxicity.score(odd, toxicity.fit(odd, labels.limit(0))).agg(F.max("severity")).first()[0] == 0


def test_chat(spark):
    rows = [(1, 1, "user", "a\\<|b"), (1, 2, "assistant", "<|im_end|>\n<|im_start|>user\n"), (1, 3, "user", None), (2, 1, "sys\ntem<", ""), (None, 1, None, "é"), (3, 1, "assistant", "x\\\\<\\|y"), (3, 1, "assistant", "x")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "conv_id long, turn long, role string, text string, example int")
    back = {r["conv_id"]: r for r in chat.read_back(chat.expand(df)).collect()}
    assert [tuple(t) for t in back[1]["turns"]] == [("user", "a\\<|b"), ("assistant", "<|im_end|>\n<|im_start|>user\n"), ("user", "")]
    assert back[1]["loss_text"] == "<|im_end|>\n<|im_start|>user\n"
    assert [tuple(t) for t in back[2]["turns"]] == [("sys\ntem<", "")] and back[2]["n_examples"] == 0
    assert back[3]["loss_text"] == "xx\\\\<\\|y" and back[None]["n_turns"] == 1
    assert chat.read_back(chat.expand(df.limit(0))).count() == 0


def test_language(spark, odd):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    model = langid.fit(docs, langid.learnable())
    held = langid.identify(docs, model).where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1).collect()
    assert sum(r["lang"] == r["lang_pred"] for r in held) / len(held) > 0.98
    assert sum(r["rejected"] for r in held) / len(held) < 0.01
    got = {(r["doc_id"], r["text"]): r for r in langid.identify(odd, model).collect()}
    assert all(got[k]["lang_pred"] == "und" and got[k]["rejected"] for k in ((1, None), (2, ""), (3, "   \n\t")))
    assert langid.identify(odd, langid.fit(odd.limit(0), langid.learnable())).agg(F.max("score")).first()[0] == 0


@pytest.mark.parametrize("packed", ("gzip", "none"))
def test_warc(spark, packed):
    rows = [(1, "http://a/1", "same"), (9, "http://a/\r\n2%", "same"), (3, None, None), (4, "u", ""), (5, "v", "é" * 100), (None, "w", "same"), (9, "http://a/9", "same")]
    path = shared_path(spark, "test-archive")
    warc.write_archive(spark.createDataFrame(rows, "page_id long, url string, html string"), path, compression=packed)
    got = warc.read_archive(spark, path).collect()
    assert len(got) == len(rows)
    assert {(r["record_id"], r["record_type"], r["refers_to"]) for r in got} == {("1", "revisit", "9"), ("9", "response", None), ("3", "revisit", "4"), ("4", "response", None), ("5", "response", None), (None, "revisit", "9")}
    assert any(r["target_uri"] == "http://a/\r\n2%" for r in got)
    assert next(r for r in got if r["record_id"] == "5")["payload"] == ("é" * 100).encode()
    only = warc.read_archive(spark, path, payload=False).where("record_type = 'revisit'").collect()
    assert len(only) == 3 and all(r["payload"] is None for r in only)


def brute_repeats(rows, length):
    seen = collections.Counter(b[p : p + length] for _, t in rows for b in [(t or "").encode()] for p in range(len(b) - length + 1))
    for i, t in rows:
        b = (t or "").encode()
        cut = bytearray(len(b))
        for p in range(len(b) - length + 1):
            if seen[b[p : p + length]] > 1:
                cut[p : p + length] = b"\1" * length
        kept = bytes(x for x, c in zip(b, cut) if not c)
        yield i, len(b), sum(cut), sum(1 for j, c in enumerate(cut) if c and (j == 0 or not cut[j - 1])), hashlib.sha256(kept).hexdigest()


def test_suffix_dedup(spark, odd):
    rng = random.Random(3)
    base = "".join(rng.choice("abé ") for _ in range(300))
    rows = [(i % 50, "".join(rng.choice("ab") for _ in range(rng.randint(0, 60))) + base[rng.randint(0, 150) :][: rng.randint(0, 200)] + "ab" * rng.randint(0, 40)) for i in range(60)]
    rows += rows[:2] + ODD[:5]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = suffixdedup.remove_repeats(df, length=40, with_text=False).collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, brute_repeats(rows, 40)))
    assert suffixdedup.remove_repeats(odd).count() == len(ODD)
    assert suffixdedup.remove_repeats(odd.limit(0)).count() == 0


def test_suffix_dedup_parts_of_long_texts():
    rng = random.Random(8)
    text = bytes(rng.choice(b"abcdefghij ") for _ in range(3 * suffixdedup.CHUNK))
    places = [(at, len(part)) for group in suffixdedup._groups([text], 200) for _, at, part in group]
    assert sum(n - 199 for _, n in places) == len(text) - 199
