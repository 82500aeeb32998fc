import hashlib

from stratamine.llm.common import table


def test_pipeline(spark):
    import corpus_pipeline

    docs = table(spark, "/root/testdata/sf0.001", "documents")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, "/root/testdata/sf0.001")
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"], name
    rows = corpus_pipeline.run(spark, "/root/testdata/sf0.001").collect()
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert {r["doc_id"] for r in rows} == set(texts)
    assert all(r["decoded_sha256"] == hashlib.sha256(texts[r["doc_id"]].encode()).hexdigest() for r in rows)
