"""Exact answers: whether a key lies in [p, q]."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.asof import asof


def exact_truth(queries: DataFrame, keys: DataFrame, cuts: list | None = None) -> DataFrame:
    """queries(filter_id, ..., p, q) with truth, by the predecessor of q: a sort-merge, not a nested loop."""
    found = asof(queries, keys.select("filter_id", F.col("k").alias("_key")), "q", "_key", [], cuts=cuts)
    return found.select(*queries.columns, F.coalesce((F.col("_key") >= F.col("p")) & (F.col("p") <= F.col("q")), F.lit(False)).alias("truth"))


def exact_counts(queries: DataFrame, ranked: DataFrame) -> DataFrame:
    """queries with exact: the number of keys in [p, q], by ranks of the predecessors of q and of p - 1."""
    rows = queries.withColumn("_p", F.col("p") - 1)
    table = ranked.select("filter_id", F.col("k").alias("_k"), (F.col("rk") + 1).alias("_upto"))
    rows = asof(rows, table, "q", "_k", ["_upto"]).withColumnRenamed("_upto", "_hi").drop("_k")
    rows = asof(rows, table, "_p", "_k", ["_upto"])
    return rows.select(*queries.columns, F.greatest(F.lit(0), F.coalesce("_hi", F.lit(0)) - F.coalesce("_upto", F.lit(0))).cast("long").alias("exact"))
