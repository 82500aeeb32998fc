"""Quality rules with thresholds that adapt to language and source.

Measures are taken of each whole text. For each (language, source) a mergeable sketch of each
rate is kept: counts by bins of a power of two cut in ``CUTS``, so quantiles are right to one part
in ``CUTS``, sketches add up exactly and in any order, and their size is bounded by the number of
bins. Sketches of sources with fewer than ``FEW`` documents are merged into their language's.
A document fails where a rate lies beyond its group's fence on the scale of logarithms: the upper
quartile times (upper / lower quartile) to the power ``REACH``. No rate has a fixed cutoff: counts
are smoothed by half a count, so a group in which nearly all documents have none still has a
spread, that of what its documents' lengths can tell; a spread under the rate's least one (a group
of texts all alike) counts as that. The thresholds are joined to the documents; the join is
broadcast when the groups number ``MAX_BROADCAST`` or less and left to Spark beyond that.

Only DataFrame functions are used. Bins and fences take exact arithmetic only, so other engines
find the same verdicts.

Defined results: null texts have no words and fail; words are split at the six ASCII white space
characters; null languages and sources are groups of their own; repeated rows count each; an
empty table gives an empty result; other columns, whatever their names, pass through
``filter_documents`` unchanged. Windows of three words are compared by 64-bit hash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import save_table

SEPARATORS = " \t\n\x0b\f\r"
SYMBOLS = "#*$%&|<>"
CUTS, FEW = 64, 50
#: Rate: (reach, least spread).
RATES = {"symbol_rate": (2, 2.0), "dup_line_rate": (3, 2.0), "repeat_rate": (4, 2.5), "word_length": (5, 1.05)}
MAX_BROADCAST = 100_000
FEW_VALUES = 32


def _without(text: Column, chars: str) -> Column:
    return F.translate(text, chars, "")


def measured(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with ``n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words`` (prefix ``__``)."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    flat = F.trim(F.translate(text, SEPARATORS, " " * len(SEPARATORS)))
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.length(F.trim(F.translate(x, SEPARATORS, " " * len(SEPARATORS)))) > 0)
    df = docs.withColumns({"__words": F.when(flat == "", F.array().cast("array<string>")).otherwise(F.split(flat, " +")), "__lines": lines})
    df = df.withColumns({
        "__n_words": F.size("__words").cast("long"),
        "__word_chars": F.length(_without(text, SEPARATORS)).cast("long"),
        "__n_symbols": (F.length(text) - F.length(_without(text, SYMBOLS))).cast("long"),
        "__n_dup_lines": (F.size("__lines") - F.size(F.array_distinct("__lines"))).cast("long"),
        "__triples": F.when(F.size("__words") < 3, F.array().cast("array<bigint>")).otherwise(F.transform(F.sequence(F.lit(0), F.size("__words") - 3), lambda i: F.xxhash64(F.get("__words", i), F.get("__words", i + 1), F.get("__words", i + 2)))),
    })
    df = df.drop("__words", "__lines").withColumn("__sorted", F.sort_array("__triples"))
    again = F.array_distinct(F.filter("__sorted", lambda x, i: (i > 0) & (x == F.get("__sorted", i - 1))))
    df = df.withColumn("__again", F.when(F.size(F.array_distinct("__sorted")) == F.size("__sorted"), F.array().cast("array<bigint>")).otherwise(again)).drop("__sorted")
    by_value = F.filter(F.transform("__triples", lambda x, i: F.when(F.array_contains("__again", x), i)), lambda i: i.isNotNull())
    # With many repeated windows a sort finds their places; its cost does not grow with their number.
    placed = F.sort_array(F.transform("__triples", lambda x, i: F.struct(x.alias("x"), i.alias("i"))))
    df = df.withColumn("__placed", F.when(F.size("__again") > FEW_VALUES, placed))
    by_sort = F.filter("__placed", lambda e, j: (e["x"] == F.get("__placed", j - 1)["x"]) | (e["x"] == F.get("__placed", j + 1)["x"]))
    by_sort = F.sort_array(F.transform(by_sort, lambda e: e["i"]))
    places = F.when(F.size("__again") == 0, F.array().cast("array<int>")).when(F.size("__again") <= FEW_VALUES, by_value).otherwise(by_sort)
    df = df.withColumn("__places", places).drop("__placed", "__again", "__triples")
    covered = F.aggregate(F.transform("__places", lambda p, j: F.when(j == 0, 3).otherwise(F.least(F.lit(3), p - F.get("__places", j - 1)))), F.lit(0), lambda n, x: n + x)
    return df.withColumn("__n_repeat_words", covered.cast("long")).drop("__places")


def _rates() -> dict[str, Column]:
    smooth = lambda n, of: (F.col(n) + F.lit(0.5)) / (F.col(of) + F.lit(1.0))
    length = F.greatest(F.col("word_chars"), F.lit(1)).cast("double") / F.greatest(F.col("n_words"), F.lit(1))
    return {"symbol_rate": smooth("n_symbols", "word_chars"), "dup_line_rate": smooth("n_dup_lines", "n_lines"), "repeat_rate": smooth("n_repeat_words", "n_words"), "word_length": length}


def _bin(x: Column) -> Column:
    """The bin of a positive number: its power of two and the cut of it; a logarithm that is off in
    its last place is put right."""
    near = F.floor(F.log2(x)).cast("int")
    scaled = x / F.pow(F.lit(2.0), near)
    power = F.when(scaled < 1, near - 1).when(scaled >= 2, near + 1).otherwise(near)
    return (power * CUTS + F.floor((x / F.pow(F.lit(2.0), power) - 1) * CUTS)).cast("int")


def _middle(b: Column) -> Column:
    power = F.floor(b / CUTS)
    return F.pow(F.lit(2.0), power) * (1 + (b - power * CUTS + F.lit(0.5)) / CUTS)


def sketches(rows: DataFrame) -> DataFrame:
    """``lang, source, rate, bin, n``: the sketches, one row a bin. Rows with ``base_failed`` don't count."""
    bins = [F.struct(F.lit(r).alias("rate"), _bin(F.col(r)).alias("bin")) for r in RATES]
    rows = rows.where(~F.col("base_failed")).select("lang", "source", F.explode(F.array(*bins)).alias("b")).select("lang", "source", "b.*")
    return rows.groupBy("lang", "source", "rate", "bin").agg(F.count(F.lit(1)).alias("n"))


def thresholds(sketch: DataFrame, groups: DataFrame) -> DataFrame:
    """``lang, source`` and a threshold for each rate, for every row of ``groups``.

    The quartiles are read off the running counts of the bins; a source with few documents uses
    the sketch of its language, which is the sum of its sources' sketches."""
    from pyspark.sql import Window

    def fences(s: DataFrame, *keys: str) -> DataFrame:
        by = Window.partitionBy(*keys, "rate")
        s = s.groupBy(*keys, "rate", "bin").agg(F.sum("n").alias("n"))
        s = s.withColumns({"upto": F.sum("n").over(by.orderBy("bin")), "all": F.sum("n").over(by)})
        quarter = lambda q: _middle(F.min(F.when(4 * F.col("upto") >= q * F.col("all"), F.col("bin"))))
        s = s.groupBy(*keys, "rate").agg(quarter(1).alias("low"), quarter(3).alias("high"), F.max("all").alias("all"))
        fence = F.lit(None).cast("double")
        for r, (reach, least) in RATES.items():
            spread, value = F.greatest(F.col("high") / F.col("low"), F.lit(least)), F.col("high")
            for _ in range(reach):
                value = value * spread
            fence = F.when(F.col("rate") == r, value).otherwise(fence)
        return s.withColumn("fence", fence)

    def wide(s: DataFrame, keys: list[str], tag: str) -> DataFrame:
        return s.groupBy(*keys).agg(*(F.max(F.when(F.col("rate") == r, F.col("fence"))).alias(f"{tag}_{r}") for r in RATES), F.max("all").alias(f"{tag}_n"))

    own = wide(fences(sketch, "lang", "source"), ["lang", "source"], "own").withColumnsRenamed({"lang": "own_lang", "source": "own_source"})
    tongue = wide(fences(sketch, "lang"), ["lang"], "lang").withColumnsRenamed({"lang": "lang_lang"})
    out = groups.join(own, F.col("lang").eqNullSafe(F.col("own_lang")) & F.col("source").eqNullSafe(F.col("own_source")), "left")
    out = out.join(tongue, F.col("lang").eqNullSafe(F.col("lang_lang")), "left")
    # Null where no document of the language passed the base rules: nothing is left to judge.
    limit = lambda r: F.coalesce(F.when(F.col("own_n") >= FEW, F.col(f"own_{r}")), F.col(f"lang_{r}"))
    return out.select("lang", "source", *(limit(r).alias(f"max_{r}") for r in RATES))


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """One row a document: id, language, source, measures, rates, ``base_failed`` and ``kept``."""
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).alias("doc_id"), F.col(lang_col).alias("lang"), F.col(source_col).alias("source"), F.col(text_col).cast("string").alias("text"))
    rows = measured(base)
    lines = F.size(F.split(F.coalesce("text", F.lit("")), "\n", -1)).cast("long")
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    rows = rows.select("doc_id", "lang", "source", *(F.col(f"__{n}").alias(n) for n in names), lines.alias("n_lines"))
    rows = rows.withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))
    rows = save_table(spark, rows.withColumns(_rates()), "measures")
    limits = save_table(spark, thresholds(sketches(rows), rows.select("lang", "source").distinct()), "limits")
    renamed = limits.withColumnsRenamed({"lang": "limit_lang", "source": "limit_source"})
    if limits.count() <= MAX_BROADCAST:
        renamed = F.broadcast(renamed)
    same = F.col("lang").eqNullSafe(F.col("limit_lang")) & F.col("source").eqNullSafe(F.col("limit_source"))
    rows = rows.join(renamed, same).drop("limit_lang", "limit_source")
    fits = ~F.col("base_failed")
    for r in RATES:
        fits = fits & (F.col(r) <= F.col(f"max_{r}"))
    return rows.withColumn("kept", fits)


def filter_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """The documents that pass. Ids tell rows apart; of rows with one id each passes or goes by
    its own text, language and source where the verdicts differ."""
    key = F.xxhash64(text_col, lang_col, source_col)
    told = docs.select(F.struct(F.col(id_col).alias("id"), key.alias("key")).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang"), F.col(source_col).alias("source"))
    passed = judge(told, "id").where("kept").select(F.col("doc_id.id").alias("pass_id"), F.col("doc_id.key").alias("pass_key")).distinct()
    rows = docs.select(F.struct("*").alias("row"), F.col(id_col).alias("row_id"), key.alias("row_key"))
    same = F.col("row_id").eqNullSafe(F.col("pass_id")) & (F.col("row_key") == F.col("pass_key"))
    return rows.join(passed, same, "left_semi").select("row.*")
