"""Query workloads: filter_id, qid, width, p, q. Deterministic, from spark.range and portable mixing."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.keyspace import BITS50, P, mix, mixed, spark_text, uniform50_of
from ..sources.tables import load
from . import oracle

HALF, HALF_OTHER = spark_text(oracle.HALF), spark_text(oracle.HALF_OTHER)


def half_of(k: np.ndarray) -> np.ndarray:
    """0 for keys of ``HALF``, 1 for those of ``HALF_OTHER``; below 0 neither."""
    return np.fmod(mixed(np.fmod(k, P), 80), 2)


def with_widths(rows: DataFrame, widths: list[int]) -> DataFrame:
    """rows(filter_id, id, p) with every width."""
    ordered = sorted(widths)
    each = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(w).cast("long").alias("width")) for i, w in enumerate(ordered)]))
    rows = rows.withColumn("_w", each)
    return rows.select("filter_id", (F.col("id") * len(widths) + F.col("_w.i")).alias("qid"), F.col("_w.width").alias("width"), "p", (F.col("p") + F.col("_w.width")).alias("q"))


def count_of(spark: SparkSession, sf_dir: str, m: int | None) -> int:
    """m, or a number for each order, as counts of queries follow the tables."""
    return m if m is not None else load(spark, sf_dir, "orders").count()


def uniform(keys: DataFrame, name: str, m: int, widths: list[int], low: int | None = None, span: int | None = None, salt: int = 5) -> DataFrame:
    return with_widths(uniform_ends(keys, name, m, low, span, salt), widths)


def uniform_ends(keys: DataFrame, name: str, m: int, low: int | None = None, span: int | None = None, salt: int = 5) -> DataFrame:
    """filter_id, id, p: the left ends of ``uniform``."""
    spark = keys.sparkSession
    if span is not None:
        hull = spark.range(1).select(F.lit(low).cast("long").alias("lo"), F.lit(span).cast("long").alias("span"))
    else:
        hull = keys.agg(F.min("k").alias("lo"), (F.max("k") - F.min("k") + 1).alias("span"))
    rows = spark.range(m).crossJoin(F.broadcast(hull))  # one row
    return rows.select(F.lit(name).alias("filter_id"), "id", F.expr(spark_text(oracle.uniform_text(salt))).alias("p"))


def uniform50_queries(spark: SparkSession, name: str, m: int, widths: list[int]) -> DataFrame:
    return with_widths(uniform50_ends(spark, name, m), widths)


def uniform50_ends(spark: SparkSession, name: str, m: int) -> DataFrame:
    """filter_id, id, p: the left ends of ``uniform50_queries``, by arrays."""

    def ends(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array(uniform50_of(b.column("id").to_numpy(), 9))], names=["id", "p"])

    return spark.range(m).mapInArrow(ends, "id long, p long").select(F.lit(name).alias("filter_id"), "id", "p")


def exponential(spark: SparkSession, sf_dir: str, name: str, widths: list[int], low: int = 0, span: int = BITS50) -> DataFrame:
    return with_widths(exponential_ends(spark, sf_dir, name, low, span), widths)


def exponential_ends(spark: SparkSession, sf_dir: str, name: str, low: int = 0, span: int = BITS50) -> DataFrame:
    p = f"{low} + CAST(round(value * 100) AS BIGINT) * {span // 50000} + {mix('event_id', 73)} % {max(1, span // 50000)}"
    return load(spark, sf_dir, "events").where("value is not null").select(F.lit(name).alias("filter_id"), F.col("event_id").alias("id"), F.expr(spark_text(p)).alias("p"))


def correlated(ranked: DataFrame, m: int, width: int, spread: int) -> DataFrame:
    """A key chosen by rank, one more, and an offset below 2^spread."""
    return correlated_arms(ranked, m, [(width, spread)]).drop("arm")


def correlated_arms(ranked: DataFrame, m: int, arms: list[tuple[int, int]]) -> DataFrame:
    """The queries of ``correlated`` for several (width, spread), numbered by arm: their keys are chosen once."""
    spark = ranked.sparkSession
    n = ranked.groupBy("filter_id").agg(F.max("n").alias("_n"))
    picks = spark.range(m).crossJoin(F.broadcast(n)).select("filter_id", F.col("id").alias("qid"), (F.expr(spark_text(mix("id", 70))) % F.col("_n")).alias("rk"), F.expr(spark_text(mix("id", 71))).alias("_off"))
    rows = picks.join(ranked.select("filter_id", "rk", "k"), ["filter_id", "rk"])
    each = [F.struct(F.lit(i).alias("arm"), F.lit(w).cast("long").alias("width"), F.expr(f"k + 1 + _off % {1 << min(s, 30)} * {1 << max(0, s - 30)}").alias("p")) for i, (w, s) in enumerate(arms)]
    rows = rows.select("filter_id", "qid", F.explode(F.array(*each)).alias("_a"))
    return rows.select("filter_id", "qid", "_a.arm", "_a.width", "_a.p", (F.col("_a.p") + F.col("_a.width")).alias("q"))


def halves(keys: DataFrame, widths: list[int]) -> DataFrame:
    """Left ends from the keys of the other half; numbered in key order."""
    other = keys.where(HALF_OTHER)
    rows = other.select("filter_id", "k", (F.row_number().over(Window.partitionBy("filter_id").orderBy("k")) - 1).cast("long").alias("id"), F.col("k").alias("p"))
    return with_widths(rows, widths)


def empty_only(answers: DataFrame) -> DataFrame:
    return answers.where("not truth")
