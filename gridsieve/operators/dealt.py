"""Probes of many filters that are too large for a broadcast: filters and their queries are dealt to the same tasks by name."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bytes of filters and queries aimed at in a task; the most of one filter's.
BYTES_A_TASK, ROWS_A_TASK = 4 << 20, 500_000
MOST_BYTES, MOST_ROWS = 32 << 20, 2_000_000


def buckets_for(filters: DataFrame, size: str, queries: DataFrame) -> int | None:
    """How many tasks to deal to, or None where one filter, or its queries, are too much for a task. Filters are stored rows; a filter may have several."""
    one = filters.groupBy("filter_id").agg(F.sum(F.length(size)).alias("_s")).agg(F.coalesce(F.sum("_s"), F.lit(0)), F.coalesce(F.max("_s"), F.lit(0))).first()
    per = queries.groupBy("filter_id").agg(F.count(F.lit(1)).alias("_n")).agg(F.coalesce(F.sum("_n"), F.lit(0)), F.coalesce(F.max("_n"), F.lit(0))).first()
    if one[1] > MOST_BYTES or per[1] > MOST_ROWS:
        return None
    return 1 + max(one[0] // BYTES_A_TASK, per[0] // ROWS_A_TASK)


def answer(filters: DataFrame, queries: DataFrame, buckets: int, maybe) -> DataFrame:
    """queries(filter_id, p, q, ...) with maybe. maybe(filters, queries), both Arrow tables of a bucket, gives an array."""
    bucket = F.pmod(F.xxhash64("filter_id"), F.lit(buckets)).alias("_bucket")
    columns = queries.columns

    def both(f: pa.Table, q: pa.Table) -> pa.Table:
        q = q.select(columns)
        return q.append_column("maybe", pa.array(maybe(f, q), pa.bool_()))

    schema = queries.withColumn("maybe", F.lit(None).cast("boolean")).schema
    return filters.select("*", bucket).groupBy("_bucket").cogroup(queries.select("*", bucket).groupBy("_bucket")).applyInArrow(both, schema)
