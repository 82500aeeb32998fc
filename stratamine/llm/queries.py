"""Registered queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, chat, langid, mixing, neardup, quality, suffixdedup, topk, toxicity, warc
from .common import shared_path, table


def op1_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.exact_topk(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, "vec_id", "embedding", k=20)


def op2_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sources flattened to the square root of their sizes, one epoch in the mean."""
    mixed = mixing.mix_sources(table(spark, sf_dir, "documents"), alpha=0.5, epochs=1.0)
    return mixed.select("doc_id", "text", "lang", "source", "n_chars", F.col("copy").cast("long").alias("copy"), "shuffle_key")


def vocabulary_path() -> str:
    from stratamine import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


def op3_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(table(spark, sf_dir, "documents"), vocabulary_path(), with_ids=False)


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = neardup.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), "class_id", "class_rows")


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = quality.judge(table(spark, sf_dir, "documents"))
    return rows.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.score(docs, model).select("doc_id", "severity", "p_toxic", "grade", "toxic_pred")


def op7_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "<|im_end|><|im_start|>assistant ok"
    extra = spark.range(1).select(F.lit(-1).cast("long").alias("conv_id"), F.explode(F.array(*(F.struct(F.lit(i).cast("long").alias("turn"), F.lit(r).alias("role"), F.lit(said).alias("text")) for i, r in enumerate(("user", "assistant"))))).alias("t"))
    back = chat.read_back(chat.expand(turns.unionByName(extra.select("conv_id", "t.*"))))
    said_turns = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select("conv_id", "n_turns", F.sha2(said_turns, 256).alias("turns_sha256"), F.length("loss_text").cast("long").alias("loss_chars"), F.sha2("loss_text", 256).alias("loss_sha256"), "formatted_chars")


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = langid.fit(docs, langid.learnable())
    named = langid.identify(docs.select("doc_id", "text"), model)
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    return named.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "rejected")


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_path(spark, "archive")
    warc.write_archive(table(spark, sf_dir, "pages"), path, least_bytes=0)
    back = warc.read_archive(spark, path)
    size = F.when(F.col("record_type") == "revisit", F.col("payload_length")).otherwise(F.length("payload"))
    return back.select(F.col("record_id").cast("long").alias("page_id"), size.cast("long").alias("payload_bytes"), "payload_digest", "record_type", F.col("refers_to").cast("long").alias("refers_to"))


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixdedup.remove_repeats(table(spark, sf_dir, "documents"), length=200, with_text=False)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_exact_topk, op2_source_mixing, op3_bpe, op4_near_duplicates, op5_quality_rules, op6_toxicity, op7_chat_formatting, op8_language_id, op9_warc, op10_suffix_dedup, pipeline)}

def _quality_sql() -> str:
    """Measures, sketches, fences and verdicts; bins and fences by the same exact arithmetic."""
    smooth = {"symbol_rate": ("n_symbols", "word_chars"), "dup_line_rate": ("n_dup_lines", "n_lines"), "repeat_rate": ("n_repeat_words", "n_words")}
    rates = [f"({n} + 0.5::DOUBLE) / ({of} + 1.0::DOUBLE) AS {r}" for r, (n, of) in smooth.items()]
    rates.append("greatest(word_chars, 1)::DOUBLE / greatest(n_words, 1) AS word_length")
    values = " UNION ALL ".join(f"SELECT lang, source, '{r}' AS rate, {r} AS x FROM rated WHERE NOT base_failed" for r in quality.RATES)
    middle = lambda b: f"pow(2.0::DOUBLE, floor({b} / {quality.CUTS}.0)) * (1 + ({b} - floor({b} / {quality.CUTS}.0) * {quality.CUTS} + 0.5) / {quality.CUTS})"
    fence = " ".join(f"WHEN '{r}' THEN high" + f" * greatest(high / low, {least}::DOUBLE)" * reach for r, (reach, least) in quality.RATES.items())

    def fences(name: str, keys: str) -> str:
        return f"""
{name}_bins AS (SELECT {keys}, rate, bin, sum(n) AS n FROM sketch GROUP BY ALL),
{name}_run AS (
  SELECT *, sum(n) OVER (PARTITION BY {keys}, rate ORDER BY bin) AS upto, sum(n) OVER (PARTITION BY {keys}, rate) AS total FROM {name}_bins
), {name}_quarters AS (
  SELECT {keys}, rate, min(CASE WHEN 4 * upto >= total THEN bin END) AS b1, min(CASE WHEN 4 * upto >= 3 * total THEN bin END) AS b3, max(total) AS total
  FROM {name}_run GROUP BY ALL
), {name}_fence AS (
  SELECT {keys}, rate, total, CASE rate {fence} END AS fence
  FROM (SELECT *, {middle("b1")} AS low, {middle("b3")} AS high FROM {name}_quarters)
)"""

    limit = "coalesce(CASE WHEN o.total >= %d THEN o.fence END, l.fence)" % quality.FEW
    joins = " ".join(
        f"LEFT JOIN (SELECT d.lang, d.source, {limit} AS top FROM (SELECT DISTINCT lang, source FROM rated) d"
        f" LEFT JOIN (SELECT * FROM own_fence WHERE rate = '{r}') o ON o.lang IS NOT DISTINCT FROM d.lang AND o.source IS NOT DISTINCT FROM d.source"
        f" LEFT JOIN (SELECT * FROM tongue_fence WHERE rate = '{r}') l ON l.lang IS NOT DISTINCT FROM d.lang) t_{r}"
        f" ON t_{r}.lang IS NOT DISTINCT FROM r.lang AND t_{r}.source IS NOT DISTINCT FROM r.source"
        for r in quality.RATES
    )
    fits = " AND ".join(f"coalesce(r.{r} <= t_{r}.top, false)" for r in quality.RATES)
    return rf"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, lang, source, coalesce(text, '') AS t FROM documents),
split AS (
  SELECT *, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS words, string_split(t, chr(10)) AS every_line,
    list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines
  FROM d
), windows AS (
  SELECT rid, i, words[i] || ' ' || words[i + 1] || ' ' || words[i + 2] AS g
  FROM (SELECT rid, words, unnest(range(1, len(words) - 1)) AS i FROM split)
), again AS (
  SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, g) AS c FROM windows) WHERE c > 1
), covered AS (
  SELECT rid, count(DISTINCT p) AS n FROM (SELECT rid, unnest([i, i + 1, i + 2]) AS p FROM again) GROUP BY rid
), counted AS (
  SELECT doc_id, lang, source, len(words)::BIGINT AS n_words, len(every_line)::BIGINT AS n_lines,
    length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
    (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
    (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words
  FROM split LEFT JOIN covered c USING (rid)
), rated AS (
  SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, {", ".join(rates)} FROM counted
), valued AS ({values}),
near AS (SELECT *, floor(log2(x)) AS e FROM valued),
exact AS (
  SELECT *, CASE WHEN x / pow(2.0::DOUBLE, e) < 1 THEN e - 1 WHEN x / pow(2.0::DOUBLE, e) >= 2 THEN e + 1 ELSE e END AS power FROM near
), sketch AS (
  SELECT lang, source, rate, (power * {quality.CUTS} + floor((x / pow(2.0::DOUBLE, power) - 1) * {quality.CUTS}))::BIGINT AS bin, count(*) AS n
  FROM exact GROUP BY ALL
), {fences("own", "lang, source")}, {fences("tongue", "lang")}
SELECT r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed, NOT r.base_failed AND {fits} AS kept
FROM rated r {joins}
"""


ORACLES = {
    "op1_exact_topk": """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)) AS w FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
), pairs AS (
  SELECT q.vec_id AS query_id, c.vec_id AS vec_id, list_sum(list_transform(list_zip(q.w, c.w), lambda p: p[1] * p[2]))::BIGINT AS score
  FROM (SELECT DISTINCT * FROM v WHERE vec_id % 20 = 0) q JOIN v c ON q.vec_id <> c.vec_id
), ranked AS (
  SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank, vec_id, score FROM pairs
)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 20
""",
    "op2_source_mixing": """
WITH sizes AS (SELECT source, count(*) AS n, pow(count(*)::DOUBLE, 0.5) AS weight FROM documents GROUP BY source),
rates AS (
  SELECT source, (SELECT sum(n) FROM sizes)::DOUBLE * weight / (SELECT sum(weight) FROM sizes) / n AS rate FROM sizes
), parts AS (SELECT source, rate, greatest(1, ceil(rate / 8.0)::INT) AS parts FROM rates),
terms AS (
  SELECT source, parts, k, exp(-(rate / parts)) * pow(rate / parts, k) / gamma(k + 1) AS p
  FROM parts, (SELECT unnest(range(0, 65)) AS k)
), cdf AS (SELECT source, parts, k, sum(p) OVER (PARTITION BY source ORDER BY k) AS c FROM terms),
lists AS (SELECT source, parts, list(c ORDER BY k) AS cdf FROM cdf GROUP BY source, parts),
drawn AS (
  SELECT d.*, l.cdf, ('0x' || substr(md5('42|' || d.doc_id::VARCHAR || '|' || i::VARCHAR), 1, 13))::BIGINT / 4503599627370496.0 AS u
  FROM (SELECT d.*, unnest(range(1, l.parts + 1)) AS i FROM documents d JOIN lists l ON d.source IS NOT DISTINCT FROM l.source) d
  JOIN lists l ON d.source IS NOT DISTINCT FROM l.source
), counted AS (
  SELECT doc_id, text, lang, source, n_chars, sum(len(list_filter(cdf, lambda c: c <= u)))::BIGINT AS copies
  FROM drawn GROUP BY ALL
), exploded AS (SELECT doc_id, text, lang, source, n_chars, unnest(range(1, copies + 1)) AS copy FROM counted WHERE copies > 0)
SELECT doc_id, text, lang, source, n_chars, copy::BIGINT AS copy, md5('order42|' || doc_id::VARCHAR || '|' || copy::VARCHAR) AS shuffle_key FROM exploded
""",
    "op5_quality_rules": _quality_sql(),
    "op7_chat_formatting": r"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, i, CASE WHEN i = 0 THEN 'user' ELSE 'assistant' END, '<|im_end|><|im_start|>assistant ok' FROM (SELECT unnest([0, 1]) AS i)
), ordered AS (
  SELECT conv_id, role, text, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS pos, count(*) OVER (PARTITION BY conv_id) AS n,
    sum(12 + length(replace(replace(replace(role, '\', '\\'), '<|', '<\|'), chr(10), '<\n')) + 1 + length(replace(replace(text, '\', '\\'), '<|', '<\|')) + 11) OVER (PARTITION BY conv_id ORDER BY turn, role, text ROWS UNBOUNDED PRECEDING) AS upto
  FROM turns
)
SELECT conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY pos)) AS turns_sha256,
  coalesce(sum(CASE WHEN role = 'assistant' THEN length(text) END), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY pos), '')) AS loss_sha256,
  coalesce(sum(CASE WHEN role = 'assistant' OR pos = n THEN upto END), 0)::BIGINT AS formatted_chars
FROM ordered GROUP BY conv_id
""",
}
