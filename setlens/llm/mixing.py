"""Mixing sources to target weights by capped water-filling; DataFrame functions only.

A source's words are its documents' word counts. The mix takes `share` times all words; a source gets words by its
weight, at most `max_epochs` times its own words, and what a clamped source leaves goes to the others by weight. A
document is taken whole floor(target / size) times; for the fractional repetition the documents of a source fall by a seeded hash
of the id into CELLS cells, whole cells are taken once more until the target is near, and in the last cell each
document gives its share of words. Only (source, cell) sums are shuffled: no document row moves, so a hot source
costs nothing.

Defined results: null text has size 0; null source is a source of its own, last in order; equal ids draw alike; an
empty table gives no rows; a source without words has target 0; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import cut, table

CELLS = 1024
WEIGHTS = (3, 1, 2)
SHARE = 1.5
MAX_EPOCHS = 2
SEED = 11
#: So many sources are broadcast at most; more are joined with the documents dealt over SALTS.
BROADCAST_SOURCES = 20_000
SALTS = 64


def sized(docs: DataFrame, seed: int) -> DataFrame:
    digest = F.md5(F.concat(F.lit(f"{seed}|"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).cast("binary"))
    part = lambda start: F.conv(F.substring(digest, start, 12), 16, 10).cast("double") / F.lit(float(1 << 48))
    return docs.select(
        "doc_id",
        "source",
        F.coalesce(F.regexp_count(F.col("text"), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long").alias("size"),
        F.floor(part(1) * CELLS).cast("int").alias("cell"),
        part(13).alias("draw"),
    )


def plan_sources(cells: DataFrame, weights=WEIGHTS, share=SHARE, max_epochs=MAX_EPOCHS) -> DataFrame:
    """(source, source_size, target, whole, last, part): how each source is taken. cells: (source, cell, words)."""
    by_name = W.orderBy(F.col("source").asc_nulls_last())
    sources = cells.groupBy("source").agg(F.sum("words").alias("source_size"))
    sources = sources.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int")))
    everything, by_level = W.partitionBy(), W.orderBy("level", F.col("source").asc_nulls_last())
    sources = (
        sources.withColumn("cap", F.col("source_size") * F.lit(max_epochs))
        .withColumn("level", F.col("cap") / F.col("weight"))
        .withColumn("total", F.sum("source_size").over(everything) * F.lit(float(share)))
        .withColumn("before", F.coalesce(F.sum("cap").over(by_level.rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
        .withColumn("rest", F.sum("weight").over(by_level.rowsBetween(0, W.unboundedFollowing)))
        .withColumn("clamped", (F.col("total") - F.col("before")) / F.col("rest") >= F.col("level"))
        .withColumn("taken_caps", F.coalesce(F.sum(F.when(F.col("clamped"), F.col("cap"))).over(everything), F.lit(0)))
        .withColumn("free_weight", F.sum(F.when(~F.col("clamped"), F.col("weight"))).over(everything))
        .withColumn("target", F.when(F.col("clamped"), F.col("cap").cast("double")).otherwise(F.col("weight") * ((F.col("total") - F.col("taken_caps")) / F.col("free_weight"))))
        .withColumn("whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long"))
        .withColumn("more", F.col("target") - F.col("whole") * F.col("source_size"))
        .select("source", "source_size", "target", "whole", "more")
    )
    run = W.partitionBy("source").orderBy("cell").rowsBetween(W.unboundedPreceding, -1)
    sums = cells.withColumn("before", F.coalesce(F.sum("words").over(run), F.lit(0)))
    other = sources.withColumnRenamed("source", "source_of")
    last = sums.join(other, sums["source"].eqNullSafe(other["source_of"]))
    last = last.where((F.col("words") > 0) & (F.col("before") <= F.col("more")))
    last = last.groupBy("source").agg(F.max(F.struct("cell", "before", "words")).alias("at"))
    last = last.withColumnRenamed("source", "source_at")
    return (
        sources.join(last, sources["source"].eqNullSafe(last["source_at"]), "left")
        .select("source", "source_size", "target", "whole", F.coalesce(F.col("at.cell"), F.lit(-1)).alias("last"), F.coalesce(F.least(F.lit(1.0), (F.col("more") - F.col("at.before")) / F.col("at.words")), F.lit(0.0)).alias("part"))
    )


def mix_sources(docs: DataFrame, weights=WEIGHTS, share=SHARE, max_epochs=MAX_EPOCHS, seed=SEED) -> DataFrame:
    """(doc_id, size, source_size, target, taken) of each document."""
    rows = sized(docs, seed)
    cells = cut(rows.groupBy("source", "cell").agg(F.sum("size").alias("words")))
    plan = cut(plan_sources(cells, weights, share, max_epochs)).withColumnRenamed("source", "source_of")
    same = rows["source"].eqNullSafe(plan["source_of"])
    if plan.count() <= BROADCAST_SOURCES:
        joined = rows.join(F.broadcast(plan), same)
    else:
        rows = rows.withColumn("salt", F.pmod(F.xxhash64("doc_id", "cell"), F.lit(SALTS)).cast("int"))
        plan = plan.withColumn("salt_of", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        joined = rows.join(plan, rows["source"].eqNullSafe(plan["source_of"]) & (rows["salt"] == plan["salt_of"]))
    extra = F.when(F.col("cell") < F.col("last"), F.col("size")).when(F.col("cell") == F.col("last"), F.floor(F.col("part") * F.col("size") + F.col("draw"))).otherwise(F.lit(0))
    taken = F.least(F.col("whole") * F.col("size") + extra, F.col("size") * F.lit(max_epochs))
    return joined.select("doc_id", "size", "source_size", "target", taken.cast("long").alias("taken"))


def op5_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents"))


ORACLE = rf"""
WITH docs AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
         md5('{SEED}|' || coalesce(CAST(doc_id AS VARCHAR), '')) AS digest
  FROM documents),
drawn AS (
  SELECT doc_id, source, size, CAST(floor((CAST('0x' || digest[1:12] AS BIGINT) / 281474976710656.0::DOUBLE) * {CELLS}) AS INT) AS cell,
         CAST('0x' || digest[13:24] AS BIGINT) / 281474976710656.0::DOUBLE AS draw
  FROM docs),
named AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source ASC NULLS LAST) - 1 AS i FROM drawn GROUP BY source),
weighed AS (SELECT *, CASE i % 3 WHEN 0 THEN 3 WHEN 1 THEN 1 ELSE 2 END AS weight, CAST(source_size * {MAX_EPOCHS} AS DOUBLE) AS cap FROM named),
levels AS (SELECT *, cap / weight AS level, (SELECT sum(source_size) * 1.5::DOUBLE FROM weighed) AS total FROM weighed),
runs AS (
  SELECT *, coalesce(sum(cap) OVER (ORDER BY level, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
         sum(weight) OVER (ORDER BY level, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest
  FROM levels),
clamps AS (SELECT *, (total - before) / rest >= level AS clamped FROM runs),
sums AS (SELECT coalesce(sum(cap) FILTER (clamped), 0) AS caps, CAST(sum(weight) FILTER (NOT clamped) AS DOUBLE) AS free FROM clamps),
targets AS (
  SELECT source, source_size, CASE WHEN clamped THEN cap ELSE weight * ((total - caps) / free) END AS target FROM clamps, sums),
plans AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS whole FROM targets),
cells AS (
  SELECT source, cell, sum(size) AS words,
         coalesce(sum(sum(size)) OVER (PARTITION BY source ORDER BY cell ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
  FROM drawn GROUP BY source, cell),
lasts AS (
  SELECT p.source, max(cell) AS last, max_by(least(1.0::DOUBLE, (target - whole * source_size - before) / words), cell) AS part
  FROM cells c JOIN plans p ON c.source IS NOT DISTINCT FROM p.source
  WHERE words > 0 AND before <= target - whole * source_size GROUP BY p.source)
SELECT d.doc_id, d.size, p.source_size, p.target,
       CAST(least(p.whole * d.size + CASE WHEN d.cell < coalesce(l.last, -1) THEN d.size WHEN d.cell = l.last THEN floor(l.part * d.size + d.draw) ELSE 0 END,
                  d.size * {MAX_EPOCHS}) AS BIGINT) AS taken
FROM drawn d JOIN plans p ON d.source IS NOT DISTINCT FROM p.source LEFT JOIN lasts l ON d.source IS NOT DISTINCT FROM l.source
"""
