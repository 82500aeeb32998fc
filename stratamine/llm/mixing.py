"""Mixing sources to target weights by Poisson replication.

A source of n documents with share s of the mixture gets the mean repetition rate
lambda = epochs * N * s / n. Each document draws its number of copies from Poisson(lambda) by
inverting the distribution at a number hashed from seed and document, is exploded by it, and the
copies are dealt out and ordered by a second hash: a global shuffle.

A rate over ``PART`` is the sum of equal smaller ones, each inverted on its own, so no term
underflows. Only DataFrame functions are used. The rates are one row a source; they are broadcast
when the sources number ``MAX_BROADCAST`` or less, and joined with salt beyond that.

Defined results: a null source is a source of its own; a source without a weight goes (weight 0);
a document's draw depends on its id alone (without an id on its text), so repeated rows get as
many copies each; null and empty texts are kept like others; an empty table stays empty; columns
named as ``copy_col`` or ``order_col`` are replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import save_table

PART, TERMS = 8.0, 64
MAX_BROADCAST, SALTS = 10_000, 64
BITS = float(1 << 52)


def hashed_unit(*parts: Column) -> Column:
    """A number in [0, 1) from 52 bits of an MD5."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 13), 16, 10).cast("double") / F.lit(BITS)


def repetition_rates(docs: DataFrame, source_col: str, weights: dict[str | None, float] | None = None, alpha: float = 0.5, epochs: float = 1.0) -> DataFrame:
    """``source, n, rate``. Without ``weights`` a source weighs its size to the power ``alpha``."""
    sizes = docs.groupBy(F.col(source_col).alias("source")).agg(F.count(F.lit(1)).alias("n"))
    if weights is None:
        sizes = sizes.withColumn("weight", F.pow(F.col("n").cast("double"), F.lit(alpha)))
    else:
        given = F.lit(0.0)
        for name, w in weights.items():
            given = F.when(F.col("source").eqNullSafe(F.lit(name)), F.lit(float(w))).otherwise(given)
        sizes = sizes.withColumn("weight", given)
    total = sizes.agg(F.sum("n").alias("n_all"), F.sum("weight").alias("weight_all"))
    rate = F.lit(float(epochs)) * F.col("n_all") * F.col("weight") / F.col("weight_all") / F.col("n")
    return sizes.crossJoin(F.broadcast(total)).select("source", "n", F.when(F.col("weight") > 0, rate).otherwise(F.lit(0.0)).alias("rate"))


def mix_sources(docs: DataFrame, weights: dict[str | None, float] | None = None, alpha: float = 0.5, epochs: float = 1.0, seed: int = 42, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", copy_col: str = "copy", order_col: str = "shuffle_key") -> DataFrame:
    """``docs`` replicated to the target weights, with the copy's number from 1 and the key that
    orders the result; rows lie in partitions by the key's hash, sorted within."""
    spark = docs.sparkSession
    docs = docs.drop(copy_col, order_col)
    rates = repetition_rates(docs, source_col, weights, alpha, epochs)
    parts = F.greatest(F.lit(1), F.ceil(F.col("rate") / PART).cast("int"))
    mean = F.col("rate") / F.col("__parts")
    # Cumulative probabilities by the recurrence p(k) = p(k - 1) * mean / k.
    first = F.struct(F.exp(-mean).alias("p"), F.array(F.exp(-mean)).alias("cdf"))
    grow = lambda s, k: F.struct((s["p"] * mean / k).alias("p"), F.concat(s["cdf"], F.array(F.element_at(s["cdf"], -1) + s["p"] * mean / k)).alias("cdf"))
    rates = rates.withColumn("__parts", parts).withColumn("__cdf", F.aggregate(F.sequence(F.lit(1), F.lit(TERMS)), first, grow)["cdf"])
    rates = save_table(spark, rates.select(F.col("source").alias("__source"), "__parts", "__cdf"), "rates")

    name = F.coalesce(F.col(id_col).cast("string"), F.md5(F.col(text_col).cast("string").cast("binary")), F.lit(""))
    rows = docs.withColumn("__name", name)
    same = F.col(source_col).eqNullSafe(F.col("__source"))
    if rates.count() <= MAX_BROADCAST:
        rows = rows.join(F.broadcast(rates), same)
    else:
        rows = rows.withColumn("__salt", F.pmod(F.xxhash64("__name"), F.lit(SALTS)))
        rates = rates.withColumn("__salt_of", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).cast("long"))
        rows = rows.join(rates, same & (F.col("__salt") == F.col("__salt_of"))).drop("__salt", "__salt_of")
    drawn = F.transform(F.sequence(F.lit(1), F.col("__parts")), lambda i: hashed_unit(F.lit(str(seed)), F.col("__name"), i.cast("string")))
    count = F.aggregate(drawn, F.lit(0), lambda n, u: n + F.size(F.filter("__cdf", lambda c: c <= u)))
    rows = rows.withColumn("__copies", count).drop("__source", "__parts", "__cdf").where("__copies > 0")
    rows = rows.withColumn(copy_col, F.explode(F.sequence(F.lit(1), F.col("__copies"))))
    rows = rows.withColumn(order_col, F.md5(F.concat_ws("|", F.lit(f"order{seed}"), "__name", F.col(copy_col).cast("string"))))
    return rows.drop("__name", "__copies").repartition(order_col).sortWithinPartitions(order_col)
