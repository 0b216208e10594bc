"""Mixing sources to target weights: capped water-filling and seeded repetition.

Every source gets a share of the word budget by its weight. A source whose share exceeds
``max_epochs`` passes over its words is clamped there and its excess is shared again by weight
until none is above. With sources ordered by cap / weight the clamped ones are a prefix, so the
fixed point is found by running sums over the (small) table of sources.

A source is then repeated: whole passes over all its documents, and for the rest a seeded order of
its documents of which the first are taken whole and the one at the edge in part, so that the words
taken meet the target to the word. The order is that of a keyed digest; sums by slice of the digest
give each slice its offset, so that no window holds more than a slice of a source.

Cases: null text has size 0; a null source is a source of its own, last in order; sources without
words have target 0; repeated doc_ids are ordered by size, and equal rows are interchangeable; an empty table
gives no rows; further columns of the input are kept only by ``mixed_documents``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import stored, table, text_of, word_count

WEIGHTS, BUDGET, MAX_EPOCHS, SEED = (5, 2, 1), 1.5, 2, "mix-1"
#: Documents aimed at in each slice of a source, and the most sources that are broadcast.
SLICE, MOST_BROADCAST = 2000, 100_000


def source_sizes(docs: DataFrame, size: Column) -> DataFrame:
    return docs.groupBy("source").agg(F.coalesce(F.sum(size), F.lit(0)).cast("long").alias("source_size"), F.count(F.lit(1)).alias("n_docs"))


def water_filling(sources: DataFrame, weights=WEIGHTS, budget: float = BUDGET, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """sources(source, source_size, ...) with weight and target; the weights repeat over the sources by code point."""
    every = Window.partitionBy()
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    rows = (
        sources.withColumn("source_no", F.row_number().over(by_name))
        .withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("source_no") - 1) % len(weights) + 1))
        .withColumn("_cap", max_epochs * F.col("source_size"))
        .withColumn("_level", F.col("_cap") / F.col("weight"))
        .withColumn("_budget", F.lit(budget) * F.sum("source_size").over(every))
    )
    by_level = Window.orderBy("_level", "source_no")
    before, after = by_level.rowsBetween(Window.unboundedPreceding, -1), by_level.rowsBetween(0, Window.unboundedFollowing)
    rows = (
        rows.withColumn("_caps", F.coalesce(F.sum("_cap").over(before), F.lit(0)))
        .withColumn("_weights", F.sum("weight").over(after))
        .withColumn("_water", (F.col("_budget") - F.col("_caps")) / F.col("_weights"))
        .withColumn("_full", F.col("_level") <= F.col("_water"))
        .withColumn("_height", F.min(F.when(~F.col("_full"), F.struct("_level", "source_no", "_water"))).over(every)["_water"])
    )
    target = F.when(F.col("_full"), F.col("_cap").cast("double")).otherwise(F.col("weight") * F.col("_height"))
    return rows.select(*sources.columns, "source_no", "weight", target.alias("target"))


def plan_mix(docs: DataFrame, seed: str = SEED, weights=WEIGHTS, budget: float = BUDGET, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """Per document: size, source_size, target, whole (full passes) and part (words of one more)."""
    rows = stored(docs.select("doc_id", "source", word_count(text_of()).alias("size")), "sizes")  # words are counted once
    targets = water_filling(source_sizes(rows, F.col("size")), weights, budget, max_epochs)
    targets = targets.withColumn("_name", F.struct(F.col("source").isNull(), F.coalesce("source", F.lit(""))))
    if targets.count() <= MOST_BROADCAST:
        targets = F.broadcast(targets)
    key = F.md5(F.concat_ws(":", F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    rows = (
        rows.withColumn("_name", F.struct(F.col("source").isNull(), F.coalesce("source", F.lit(""))))
        .join(targets.drop("source"), "_name")
        .withColumn("_key", key)
        .withColumn("_slices", F.greatest(F.lit(1), (F.col("n_docs") / SLICE).cast("int")))
        .withColumn("_slice", (F.conv(F.substring("_key", 1, 8), 16, 10).cast("long") * F.col("_slices") / F.lit(1 << 32)).cast("int"))
        .select("doc_id", "source_no", "size", "source_size", "target", "_key", "_slice")
    )
    per_slice = rows.groupBy("source_no", "_slice").agg(F.sum("size").alias("_words"))
    before = Window.partitionBy("source_no").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    offsets = per_slice.select("source_no", "_slice", F.coalesce(F.sum("_words").over(before), F.lit(0)).alias("_offset"))
    within = Window.partitionBy("source_no", "_slice").orderBy("_key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    passes = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    return (
        rows.withColumn("_run", F.coalesce(F.sum("size").over(within), F.lit(0)))
        .join(offsets, ["source_no", "_slice"])
        .withColumn("whole", F.least(passes, F.lit(max_epochs)))
        .withColumn("_more", F.round(F.col("target") - F.col("whole") * F.col("source_size")).cast("long"))
        .withColumn("part", F.greatest(F.lit(0), F.least("size", F.col("_more") - F.col("_offset") - F.col("_run"))).cast("long"))
        .select("doc_id", "size", "source_size", "target", "whole", "part")
    )


def mixed_documents(docs: DataFrame, seed: str = SEED) -> DataFrame:
    """The documents of the mix: one row a pass, a document at the edge cut to its first words. Same columns."""
    # Rows that repeat a doc_id and size are taken alike, so a row meets one row of the plan.
    plan = plan_mix(docs, seed).groupBy(F.col("doc_id").alias("_id"), F.col("size").alias("_size")).agg(F.max("whole").alias("whole"), F.max("part").alias("part"))
    rows = docs.withColumn("_words", word_count(text_of())).join(plan, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_words") == F.col("_size")))
    takes = F.concat(F.array_repeat(F.col("_words"), F.col("whole").cast("int")), F.when(F.col("part") > 0, F.array("part")).otherwise(F.array().cast("array<bigint>")))
    rows = rows.withColumn("_take", F.explode(takes))
    cut = F.concat_ws(" ", F.slice(F.split(F.trim(F.regexp_replace(text_of(), r"[\x20\x09-\x0D]+", " ")), " "), 1, F.col("_take").cast("int")))
    text = F.when(F.col("_take") == F.col("_words"), F.col("text")).otherwise(cut)
    rows = rows.withColumn("text", text)
    if "n_chars" in docs.columns:
        rows = rows.withColumn("n_chars", F.length("text").cast("long"))
    return rows.select(*docs.columns)


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = plan_mix(table(spark, sf_dir, "documents"))
    return plan.select("doc_id", "size", "source_size", "target", (F.col("whole") * F.col("size") + F.col("part")).cast("long").alias("taken"))


ORACLE = r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS no FROM d GROUP BY source),
w AS (SELECT *, CASE (no - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight FROM s),
l AS (SELECT *, 2 * source_size AS cap, (2 * source_size)::DOUBLE / weight AS level, 1.5::DOUBLE * sum(source_size) OVER () AS budget FROM w),
r AS (SELECT *, (budget - coalesce(sum(cap) OVER (ORDER BY level, no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE)
        / sum(weight) OVER (ORDER BY level, no ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS water FROM l),
h AS (SELECT min_by(water, (level, no)) AS height FROM r WHERE level > water),
t AS (SELECT source, source_size, CASE WHEN level <= water THEN cap::DOUBLE ELSE weight * height END AS target FROM r LEFT JOIN h ON true),
p AS (SELECT d.doc_id, d.size, t.source_size, t.target,
        CASE WHEN t.source_size > 0 THEN least(2, floor(t.target / t.source_size))::BIGINT ELSE 0 END AS whole,
        coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY md5('mix-1:' || d.doc_id), d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS run
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
  (whole * size + greatest(0, least(size, round(target - whole * source_size)::BIGINT - run)))::BIGINT AS taken
FROM p
"""
