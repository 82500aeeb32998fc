"""The corpus pipeline: language ID, near-duplicate removal, repeated-passage removal, mixing of
sources, tokenization. Each stage takes (spark, docs, sf_dir) and works on all its predecessor
kept; its result is written as Parquet and reread as the next one's docs.

Nulls, repeated rows and empty tables follow the operators' own rules (see their docstrings).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stratamine.llm import bpe, langid, mixing, neardup, suffixdedup
from stratamine.llm.common import save_table, table
from stratamine.llm.queries import vocabulary_path

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the language models reject go."""
    model = langid.fit(docs, langid.learnable())
    return langid.identify(docs.select(*COLUMNS), model).where("not rejected").select(*COLUMNS)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class stays."""
    return neardup.keep_one(docs.select(*COLUMNS))


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bytes covered by a 200-byte string that occurs elsewhere go; the documents stay."""
    cleaned = suffixdedup.remove_repeats(docs.select(*COLUMNS), length=200)
    n_chars = F.when(F.col("n_removed") > 0, F.length("text")).otherwise(F.col("n_chars")).cast("long")
    return cleaned.withColumn("n_chars", n_chars).select(*COLUMNS)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources weigh the square root of their size; documents repeat by Poisson counts."""
    return mixing.mix_sources(docs.select(*COLUMNS), alpha=0.5, epochs=1.0).select(*COLUMNS)


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document, with digests of the ids and of the bytes decoded from them."""
    return bpe.encode_documents(docs, vocabulary_path())


STAGES = [
    ("language_id", identify_language),
    ("near_duplicates", drop_near_duplicates),
    ("suffix_dedup", drop_repeated_passages),
    ("mixing", mix),
    ("bpe", tokenize),
]

#: Samples, signatures and merges are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = save_table(spark, stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
