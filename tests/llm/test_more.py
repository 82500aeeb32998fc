"""Appended archives, thresholds by group, and columns whose names clash with the operators' own."""

import random

from pyspark.sql import functions as F

from stratamine.llm import common, langid, neardup, quality, suffixdedup, toxicity, warc
from stratamine.llm.common import shared_path


def test_archive_grows_by_a_second_write(spark):
    path = shared_path(spark, "test-append")
    for page in (1, 2):
        warc.write_archive(spark.createDataFrame([(page, "u", f"body {page}")], "page_id long, url string, html string"), path)
    assert {r["record_id"] for r in warc.read_archive(spark, path).collect()} == {"1", "2"}


def test_empty_archive(spark):
    path = shared_path(spark, "test-empty")
    warc.write_archive(spark.createDataFrame([], "page_id long, url string, html string"), path)
    assert warc.read_archive(spark, path).count() == 0


def test_unwanted_payloads_are_not_read(spark, monkeypatch):
    rows = [{"record_id": i, "record_type": "response", "target_uri": "u", "date": "d", "payload": b"x" * 50, "refers_to": None} for i in (1, 2)]
    import io

    seen = []
    monkeypatch.setattr(warc, "digest", lambda body, was=warc.digest: seen.append(body) or was(body))
    data = b"".join(map(warc.record, rows))
    seen.clear()
    found = list(warc.records(io.BytesIO(data), {"record_id": {"2"}}, True))
    assert [r["record_id"] for r in found] == ["2"] and len(seen) == 1


def test_thresholds_follow_their_group(spark):
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 8)))
    rows = []
    for i in range(160):
        words = [word() for _ in range(rng.randint(60, 400))]
        if i % 2:  # a source of code: symbols are usual
            words = [w + "#" * rng.randint(0, 2) for w in words]
        rows.append((i, " ".join(words), "en", "code" if i % 2 else "prose"))
    rows += [(900, " ".join(word() + "#" for _ in range(200)), "en", "prose"), (901, " ".join(word() + "#" for _ in range(200)), "en", "code")]
    judged = quality.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string"))
    limits = {r["source"]: r["top"] for r in judged.groupBy("source").agg(F.max("max_symbol_rate").alias("top")).collect()}
    assert limits["code"] > 5 * limits["prose"]
    kept = {r["doc_id"]: r["kept"] for r in judged.collect()}
    assert not kept[900] and kept[901]
    assert sum(kept[i] for i in range(160)) >= 158


def test_clashing_columns(spark):
    rng = random.Random(2)
    text = " ".join("".join(rng.choice("abcdef") for _ in range(5)) for _ in range(120))
    rows = [(1, text, "en", "s", 7), (2, text, "en", "s", 8), (3, None, None, None, 9), (4, "", "en", "s", 10)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, extra int")
    for name in ("node", "row"):
        kept = neardup.keep_one(docs.withColumnRenamed("extra", name))
        assert name in kept.columns and sorted(r[name] for r in kept.collect()) == [7, 9, 10]
    for name in ("row", "n_words"):
        kept = quality.filter_documents(docs.withColumnRenamed("extra", name))
        assert kept.columns == [*docs.columns[:-1], name] and sorted(r[name] for r in kept.collect()) == [7, 8]
    labels = spark.createDataFrame([(1, 1), (1, None), (2, 0), (9, 1)], "doc_id long, toxic int")
    scored = toxicity.score(docs.withColumnRenamed("extra", "severity"), toxicity.fit(docs, labels))
    assert scored.count() == 4 and dict(scored.dtypes)["severity"] == "double"
    named = langid.identify(docs.withColumnRenamed("extra", "score"), langid.fit(docs, F.lit(True)))
    assert named.count() == 4 and dict(named.dtypes)["score"] == "double"
    cleaned = suffixdedup.remove_repeats(docs.withColumnRenamed("extra", "n_bytes"))
    assert {r["doc_id"]: r["n_removed"] for r in cleaned.collect()} == {1: len(text), 2: len(text), 3: 0, 4: 0}


def test_shared_weights_are_those_of_the_pairs():
    rng = random.Random(3)
    shingles, weights = neardup.Shingles(), neardup.Weights(bytes(rng.randrange(33) for _ in range(neardup.TABLE)))
    texts = [" ".join(rng.choice("abc") for _ in range(rng.randrange(1, 400))) for _ in range(40)]
    found = [shingles.of(t) for t in texts]
    assert any((counts > 1).any() for _, counts in found)
    whole = [(names, weights.of(names, counts)) for names, counts in found]
    for x, y, i, j in ((found[:25], found[25:], 0, 25), (found, found, 0, 0)):
        shared = neardup.shared_weights(x, y, weights.factors).astype(float)
        for a in range(len(x)):
            for b in range(len(y)):
                total = whole[i + a][1].sum() + whole[j + b][1].sum()
                assert x is y and a == b or shared[a, b] / (total - shared[a, b]) == neardup.similarity(whole[i + a], whole[j + b])


def test_near_duplicates_list_no_pairs_of_a_template(spark, monkeypatch):
    """Links of a template grow with its texts, not with their pairs, and classes stay exact."""
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    template, rows = [word() for _ in range(300)], []
    for i in range(160):
        words = list(template)
        for at in rng.sample(range(300), rng.choice((1, 4, 8, 9, 10))):
            words[at] = word()
        rows.append((i, " ".join(words)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    shingles, weights = neardup.Shingles(), neardup.Weights(neardup.document_frequencies(df, "text")[0])
    known = [(names, weights.of(names, counts)) for names, counts in (shingles.of(t) for _, t in rows)]
    want = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if neardup.similarity(known[i], known[j]) >= neardup.SIMILARITY and want[i] != want[j]:
                low, high = sorted((want[i], want[j]))
                want = [low if w == high else w for w in want]
    assert 1 < len(set(want)) < len(rows)
    listed, save = [], neardup.save_table

    def saved(spark, df, label):
        out = save(spark, df, label)
        if label == "pairs":
            listed.append(out.count())
        return out

    monkeypatch.setattr(neardup, "save_table", saved)
    got = {r["id"]: r["class_id"] for r in neardup.near_duplicates(df).collect()}
    assert got == dict(enumerate(want))
    assert sum(listed) < neardup.SAMPLES // neardup.BAND * len(rows)


def test_steps_leave_no_files_that_nothing_reads(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(common, "shared_dir", lambda spark: f"file://{tmp_path}")
    shuffled = lambda: {str(b) for b in spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllBlocks().mkString(" ").split() if b.startswith("shuffle")}
    tables = lambda: sorted(p.name.rpartition("-")[0] for p in tmp_path.glob("*/*"))
    before = shuffled()
    saved = common.save_table(spark, spark.range(1000).repartition(3, "id"), "one")
    assert not shuffled() - before and saved.count() == 1000
    common.drop_tables(saved)
    assert not tables()

    rng = random.Random(5)
    words = [rng.choice("abcdefghij") * 3 + str(i) for i in range(400)]
    docs = [(i, " ".join(words[i : i + 60] + words[300:340])) for i in range(0, 100, 5)] + [(500, None), (500, None), (501, "")]
    docs = spark.createDataFrame(docs, "doc_id long, text string")
    cleaned = suffixdedup.remove_repeats(docs, length=40)
    assert tables() == ["found"]
    once = sorted(map(str, cleaned.collect()))
    assert once == sorted(map(str, cleaned.collect())) and len(once) == 23 and sum(r["n_removed"] for r in cleaned.collect()) > 1000
    kept = neardup.near_duplicates(docs)
    assert set(tables()) <= {"found", "rooted", "links", "pairs", "alike"}
    assert sorted(r["id"] for r in kept.where("node is null").collect()) == [500, 500] and kept.count() == 23
