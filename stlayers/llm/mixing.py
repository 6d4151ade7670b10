"""Mixing sources to target weights.

Words are summed per source, each source gets a target (water filling under a ceiling of three times its
size), and a document is taken floor(rate) times plus once more when a hash of its id falls below the
fraction. The source table is one row per source; it is collected only up to a checked number of sources
and joined by broadcast, beyond it by a shuffle on (source, salt), so that a hot source is never one task.

Defined cases: null text has size 0; null source is a source of its own, last in order; a source without
words has target and rate 0; a null doc_id draws from the hash of the word "null"; repeated rows draw alike;
an empty table gives an empty result; other columns pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import durable, table, word_count

WEIGHTS = (5, 2, 1)
MAX_REPEAT = 3
BROADCAST_SOURCES = 50_000
SALTS = 64


def ranked_sources(per: DataFrame) -> DataFrame:
    """per(source, source_size) with rank, counted from 0 in order of source, null last. Sources are dealt by range and
    counted per part, so that no task orders them all."""
    dealt = durable(per.withColumn("last", F.col("source").isNull()).repartitionByRange("last", "source").withColumn("part", F.spark_partition_id()), "sources")
    counts = {r["part"]: r["n"] for r in dealt.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()}  # one row for each part
    before, total = [], 0
    for part in sorted(counts):
        before += [F.lit(part), F.lit(total)]
        total += counts[part]
    inside = F.row_number().over(Window.partitionBy("part").orderBy("last", "source")) - 1
    start = F.element_at(F.create_map(*before), F.col("part")) if before else F.lit(0)
    return dealt.withColumn("rank", (start + inside).cast("long")).drop("last", "part")


def source_rates(sizes: DataFrame, weights=WEIGHTS, max_repeat: int = MAX_REPEAT) -> DataFrame:
    """(source, source_size, target, rate) from rows (source, size).

    Level t gives target = min(max_repeat * size, weight * t) with the targets summing to all sizes. Sources whose ceiling
    lies under the level are full; a level for the others follows from two sums, and filling goes on until none is added.
    Sources fill in the order of ceiling / weight, so that few rounds do; no task holds all sources.
    """
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    weight = F.element_at(F.array(*[F.lit(int(w)) for w in weights]), (F.col("rank") % len(weights) + 1).cast("int"))
    ranked = durable(ranked_sources(per).withColumn("weight", weight.cast("long")), "ranked")
    ceiling = (F.col("source_size") * max_repeat).cast("double")
    level, full = None, -1
    while True:
        is_full = F.lit(False) if level is None else ceiling < F.col("weight") * F.lit(level)
        r = ranked.agg(F.sum("source_size").alias("total"), F.sum("weight").alias("all_weight"), F.sum(is_full.cast("long")).alias("n"),
                       F.sum(F.when(is_full, F.col("source_size"))).alias("full_size"), F.sum(F.when(is_full, F.col("weight"))).alias("full_weight")).first()
        if not r["total"] or r["n"] == full or r["all_weight"] == (r["full_weight"] or 0):
            break
        full = r["n"]
        level = float(r["total"] - max_repeat * (r["full_size"] or 0)) / (r["all_weight"] - (r["full_weight"] or 0))
    target = F.least(ceiling, F.col("weight") * F.lit(0.0 if level is None else level))
    rate = F.when(F.col("source_size") > 0, F.least(F.lit(float(max_repeat)), F.col("target") / F.col("source_size"))).otherwise(0.0)
    return ranked.select("source", "source_size", target.alias("target")).withColumn("rate", rate)


def draw(doc_id: Column, seed: int) -> Column:
    """A number in [0, 1) that depends on the id and the seed alone."""
    name = F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null")))
    return F.conv(F.substring(F.md5(name.cast("binary")), 1, 13), 16, 10).cast("double") / float(1 << 52)


def with_rates(docs: DataFrame, rates: DataFrame, limit: int = BROADCAST_SOURCES) -> DataFrame:
    """docs(doc_id, source, ...) with the columns source_size, target and rate of their source."""
    spark = docs.sparkSession
    renamed = rates.select(F.col("source").alias("its"), "source_size", "target", "rate")
    few = renamed.limit(limit + 1).collect()
    if len(few) <= limit:
        small = spark.createDataFrame(few, renamed.schema)
        return docs.join(F.broadcast(small), docs["source"].eqNullSafe(F.col("its"))).drop("its")
    salted = renamed.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    left = docs.withColumn("own", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int"))
    return left.join(salted, left["source"].eqNullSafe(F.col("its")) & (F.col("own") == F.col("salt"))).drop("its", "own", "salt")


def with_copies(docs: DataFrame, rates: DataFrame, seed: int = 17) -> DataFrame:
    rated = with_rates(docs, rates)
    whole = F.floor("rate")
    extra = (draw(F.col("doc_id"), seed) < F.col("rate") - whole).cast("long")
    return rated.withColumn("copies", whole + extra)


def mix_sources(docs: DataFrame, weights=WEIGHTS, max_repeat: int = MAX_REPEAT, seed: int = 17) -> DataFrame:
    """Every document as often as the mix takes it; columns as in docs, which travel as one struct."""
    rates = source_rates(docs.select("source", word_count(F.col("text")).alias("size")), weights, max_repeat)
    rows = docs.select("doc_id", "source", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))
    copies = with_copies(rows, rates, seed).where(F.col("copies") > 0)
    repeated = copies.select("row", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return repeated.select(*[F.col("row")[c].alias(c) for c in docs.columns])


def op2_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", word_count(F.col("text")).alias("size"))
    sized = durable(docs, "sizes")
    return with_copies(sized, source_rates(sized)).select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).cast("long").alias("taken"))


ORACLE = {
    "op2_mix_sources": r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size FROM documents),
p AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
r AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS rank FROM p),
w AS (SELECT *, CASE rank % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM r),
f AS (SELECT *, sum(source_size) OVER () AS total, sum(weight) OVER () AS all_weight,
        coalesce(sum(source_size) OVER b, 0) AS full_size, coalesce(sum(weight) OVER b, 0) AS full_weight
      FROM w WINDOW b AS (ORDER BY CAST(source_size * 3 AS DOUBLE) / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
v AS (SELECT *, CAST(total - 3 * full_size AS DOUBLE) / CAST(all_weight - full_weight AS DOUBLE) AS level FROM f),
o AS (SELECT level AS fin FROM v WHERE CAST(source_size * 3 AS DOUBLE) >= weight * level
      ORDER BY CAST(source_size * 3 AS DOUBLE) / weight, rank LIMIT 1),
t AS (SELECT source, source_size, coalesce(least(CAST(source_size * 3 AS DOUBLE), weight * fin), 0.0) AS target FROM v LEFT JOIN o ON true),
q AS (SELECT *, CASE WHEN source_size > 0 THEN least(3.0::DOUBLE, target / source_size) ELSE 0.0 END AS rate FROM t),
c AS (SELECT doc_id, size, source_size, target, rate,
        CAST(CAST('0x' || substr(md5('17:' || coalesce(CAST(doc_id AS VARCHAR), 'null')), 1, 13) AS BIGINT) AS DOUBLE) / 4503599627370496.0 AS u
      FROM d JOIN q ON d.source IS NOT DISTINCT FROM q.source)
SELECT doc_id, size, source_size, target,
       CAST(size * (floor(rate) + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END) AS BIGINT) AS taken FROM c""",
}
QUERIES = {"op2_mix_sources": op2_mix_sources}
