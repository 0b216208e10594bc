"""Approximate range counts from the grid or the model alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.asof import asof, cuts_for, range_number
from . import model
from .filter import GridFilter, running
from .probe import cells_of


def ones_with_rows(f: GridFilter, keys: DataFrame) -> DataFrame:
    """filter_id, pos, mult: cells with the number of rows (keys with multiplicity) that fall into them."""
    return f.place(keys.select("filter_id", "k", "mult"), "k", "pos").groupBy("filter_id", "pos").agg(F.sum("mult").alias("mult"))


def prefix_counts(ones: DataFrame) -> DataFrame:
    """filter_id, pos, upto: rows at or before each cell, in two levels."""
    return running(ones.select("filter_id", "pos", "mult"), F.floor(F.col("pos") / (1 << 20)), "pos", {"upto": F.col("mult")})


def approx_count(f: GridFilter, ones: DataFrame, queries: DataFrame) -> DataFrame:
    """queries with approx: rows in the cells of [f(p), f(q)], never below the truth; the excess is in the end cells."""
    table = prefix_counts(ones).select("filter_id", F.col("pos").alias("_pos"), F.col("upto").alias("_upto"))
    rows = cells_of(f, queries).withColumn("_before", F.col("a") - 1)
    rows = asof(rows, table, "b", "_pos", ["_upto"]).withColumnRenamed("_upto", "_hi").drop("_pos")
    rows = asof(rows, table, "_before", "_pos", ["_upto"])
    return rows.select(*queries.columns, F.greatest(F.lit(0), F.coalesce("_hi", F.lit(0)) - F.coalesce("_upto", F.lit(0))).cast("long").alias("approx"))


def model_count(f: GridFilter, queries: DataFrame) -> DataFrame:
    """queries with approx: n times the difference of the model's CDF."""
    rows = model.cdf(queries, f.pieces, "p").withColumnRenamed("cdf", "_low")
    rows = model.cdf(rows, f.pieces, "q").join(f.meta.select("filter_id", F.col("n").alias("_n")), "filter_id")
    return rows.select(*queries.columns, (F.col("_n") * (F.col("cdf") - F.col("_low"))).alias("approx"))


def exact_rows(queries: DataFrame, keys: DataFrame) -> DataFrame:
    """queries with exact: rows with a key in [p, q]."""
    cuts = cuts_for("k", keys)
    table = running(keys.select("filter_id", "k", "mult"), range_number(F.col("k"), cuts), "k", {"_upto": F.col("mult")}).select("filter_id", F.col("k").alias("_k"), "_upto")
    rows = asof(queries.withColumn("_p", F.col("p") - 1), table, "q", "_k", ["_upto"]).withColumnRenamed("_upto", "_hi").drop("_k")
    rows = asof(rows, table, "_p", "_k", ["_upto"])
    return rows.select(*queries.columns, (F.coalesce("_hi", F.lit(0)) - F.coalesce("_upto", F.lit(0))).cast("long").alias("exact"))


def count_error(counted: DataFrame, keys: DataFrame, *by: str) -> DataFrame:
    """Per group of queries: totals, and the least and greatest excess."""
    rows = exact_rows(counted, keys)
    gap = F.col("approx") - F.col("exact")
    return rows.groupBy(*by).agg(F.count(F.lit(1)).alias("queries"), F.sum("exact").alias("exact"), F.sum("approx").alias("approx"), F.min(gap).alias("least"), F.max(gap).alias("most"))
