"""Mixing sources to target weights by Poisson replication, with DataFrame functions.

A source's mean rate is weight share x epochs x all bytes / its own bytes. A
document's count is the inverse of the Poisson distribution with that mean at a
uniform value hashed from seed and doc_id: the least k with u < CDF(k), so a
run gives the same copies every time and a lost task repeats itself exactly.
Cumulative probabilities are listed over 12 standard deviations and 40 around the
mean only; what lies outside is less than 52 bits can tell.
Copies are exploded and dealt to partitions by a hash of (seed, doc_id, copy),
sorted by it inside: a global shuffle without a sampling pass.

Null text: no bytes; null source: a source of its own, shown as null; sources
that are missing in weights have default_weight. A source without bytes cannot
reach any weight: it takes no part in the shares, and its documents have the
rate epochs. Rows with one doc_id share their count, and so do null ones.
An empty table gives no rows; texts are copied whole, however long. All columns
are kept; own columns copy and shuffle_key are replaced.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from driftfields.llm.common import saved

#: Above so many probabilities (8 bytes each) or sources the rate table is joined by a salted shuffle instead of a broadcast.
BROADCAST_NUMBERS, BROADCAST_SOURCES = 4_000_000, 50_000
#: Copies that one array of numbers lists at most.
COPIES = 10_000
SALTS = 64


def hash_unit(*parts: Column) -> Column:
    """52 bits of an md5 as a double in (0, 1)."""
    x = F.conv(F.substring(F.md5(F.concat_ws(":", *parts).cast("binary")), 1, 13), 16, 10).cast("double")
    return (x + 0.5) / F.lit(float(1 << 52))


def source_rates(docs: DataFrame, weights: dict[str, float] | None, default_weight: float, epochs: float) -> DataFrame:
    """source, size, rate: one row per source."""
    sizes = docs.groupBy("source").agg(F.coalesce(F.sum(F.octet_length("text").cast("long")), F.lit(0)).alias("size"))
    given = F.create_map(*[F.lit(x) for kv in weights.items() for x in kv]) if weights else None
    weight = F.coalesce(F.element_at(given, F.coalesce("source", F.lit(""))), F.lit(float(default_weight))) if weights else F.lit(float(default_weight))
    sizes = sizes.withColumn("weight", F.when(F.col("size") > 0, weight).otherwise(0.0))
    total = sizes.agg(F.sum("size").alias("all_size"), F.sum("weight").alias("all_weight"))
    # one row, by construction
    share = F.col("weight") / F.col("all_weight") * F.lit(float(epochs)) * F.col("all_size") / F.col("size")
    return sizes.crossJoin(F.broadcast(total)).select("source", "size", F.when(F.col("size") == 0, F.lit(float(epochs))).when(F.col("weight") == 0, 0.0).otherwise(share).alias("rate"))


def log_factorial(k: Column) -> Column:
    """ln k!, by Stirling's series for large k."""
    x = k.cast("double")
    series = x * F.ln(x) - x + 0.5 * F.ln(2 * math.pi * x) + 1 / (12 * x) - 1 / (360 * x * x * x)
    some = F.aggregate(F.sequence(F.lit(1).cast("long"), F.greatest(k, F.lit(1))), F.lit(0.0), lambda t, j: t + F.ln(j))
    return F.when(k <= 1000, some).otherwise(series)


def poisson_tables(rates: DataFrame) -> DataFrame:
    """rates + start and cdf, the cumulative probabilities from start on, as far as 52 bits can tell."""
    wide = 12 * F.sqrt("rate") + 40
    start = F.greatest(F.floor(F.col("rate") - wide), F.lit(0)).cast("long")
    w = W.partitionBy("source").orderBy("k").rowsBetween(W.unboundedPreceding, 0)
    terms = rates.withColumn("start", start).withColumn("k", F.explode(F.sequence("start", F.ceil(F.col("rate") + wide).cast("long"))))
    terms = terms.withColumn("logfact", log_factorial(F.col("start")) + F.sum(F.when(F.col("k") > F.col("start"), F.ln("k")).otherwise(0.0)).over(w))
    p = F.when(F.col("rate") > 0, F.exp(-F.col("rate") + F.col("k") * F.ln("rate") - F.col("logfact"))).otherwise(F.when(F.col("k") == 0, 1.0).otherwise(0.0))
    terms = terms.withColumn("c", F.sum(p).over(w))
    return terms.groupBy("source").agg(F.first("start").alias("start"), F.array_sort(F.collect_list("c")).alias("cdf"))


def mix_sources(docs: DataFrame, weights: dict[str, float] | None = None, default_weight: float = 1.0, epochs: float = 1.0, seed: str = "mix") -> DataFrame:
    """docs replicated to the target weights and shuffled; adds copy (from 1) and shuffle_key."""
    docs = docs.drop("copy", "shuffle_key")
    table = saved(poisson_tables(source_rates(docs, weights, default_weight, epochs)), "mix-rates").withColumnRenamed("source", "_source")
    u = hash_unit(F.lit(seed), F.col("doc_id").cast("string"))
    size = table.agg(F.count("*").alias("n"), F.sum(F.size("cdf")).alias("numbers")).first()
    if size["n"] <= BROADCAST_SOURCES and (size["numbers"] or 0) <= BROADCAST_NUMBERS:
        joined = docs.join(F.broadcast(table), F.col("source").eqNullSafe(F.col("_source")))
    else:
        salted = docs.withColumn("_salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)))
        wide = table.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
        joined = salted.join(wide, F.col("source").eqNullSafe(F.col("_source")) & (salted["_salt"] == wide["_salt"])).drop("_salt")
    n = F.col("start") + F.size(F.filter("cdf", lambda c: c <= u))
    copies = joined.withColumn("_n", n).where("_n > 0").drop("cdf", "start", "_source")
    copies = copies.withColumn("_from", F.explode(F.sequence(F.lit(1).cast("long"), F.col("_n"), F.lit(COPIES).cast("long"))))
    copies = copies.withColumn("copy", F.explode(F.sequence("_from", F.least(F.col("_n"), F.col("_from") + COPIES - 1)))).withColumn("copy", F.col("copy").cast("int")).drop("_n", "_from")
    key = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), F.lit("order"), F.col("doc_id").cast("string"), F.col("copy").cast("string")).cast("binary")), 1, 15), 16, 10).cast("long")
    return copies.withColumn("shuffle_key", key).repartition("shuffle_key").sortWithinPartitions("shuffle_key", "doc_id", "copy")
