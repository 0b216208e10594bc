"""As-of lookup: for each point the last table row at or before it, as a window over the union of both.

One filter may hold most rows, so windows are cut into key ranges: splitters from a quantile sketch of both sides, as points may
crowd where the table doesn't, and each range begins with the last table row of the ranges before it, from a table of one row a range.
A range's window sorts its rows (spilling where it must) and passes over them once.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import leaf_bytes

#: Rows aimed at in a range, and the most ranges that a sketch is asked for.
ROWS_A_RANGE, MOST_RANGES = 200_000, 10_000
#: Cuts up to which the range of a value is a tree of comparisons; beyond, a search in Arrow batches.
MOST_COMPARED = 512


#: Bytes of the tables read below which no ranges are needed, nor rows counted.
SMALL = 64 << 20


def cuts_for(key: str, *sides: DataFrame) -> list:
    """Splitters of all sides' keys together, where the tables they come from are large."""
    if sum(map(leaf_bytes, sides)) < SMALL:
        return []
    every = sides[0].select(key)
    for s in sides[1:]:
        every = every.union(s.select(key))
    return splitters(every, key, ROWS_A_RANGE)


def splitters(table: DataFrame, key: str, rows_a_range: int) -> list:
    """Keys that cut the table into like parts; none for a small table."""
    n = table.count()
    ranges = min(MOST_RANGES, n // rows_a_range)
    if ranges < 2:
        return []
    shares = [i / ranges for i in range(1, ranges)]
    return sorted(set(table.agg(F.percentile_approx(key, shares, max(10_000, 20 * ranges)).alias("s")).first()["s"] or []))


def range_number(column, cuts: list):
    """How many cuts are at or below the value: a balanced tree of comparisons, so a row costs their logarithm."""
    if len(cuts) > MOST_COMPARED:
        at = np.array(cuts)

        @F.pandas_udf("int")
        def search(x: pd.Series) -> pd.Series:
            return pd.Series(np.where(x.isna(), 0, np.searchsorted(at, x.fillna(0).to_numpy(at.dtype), side="right")).astype(np.int32))

        return search(column)

    def below(low: int, high: int):
        if low == high:
            return F.lit(low)
        middle = (low + high) // 2
        return F.when(column < F.lit(cuts[middle]), below(low, middle)).otherwise(below(middle + 1, high))

    return F.when(column.isNull(), 0).otherwise(below(0, len(cuts))) if cuts else F.lit(0)


def asof(points: DataFrame, table: DataFrame, at: str, key: str, values: list[str], by: tuple[str, ...] = ("filter_id",), cuts: list | None = None) -> DataFrame:
    """points with the values (and the key, as ``key``) of the table row with the greatest key <= at, nulls if none."""
    cuts = cuts_for("_at", table.select(F.col(key).alias("_at")), points.select(F.col(at).alias("_at"))) if cuts is None else cuts
    row = F.struct(F.col(key).alias(key), *values)
    right = table.select(*by, F.col(key).alias("_at"), F.lit(0).alias("_side"), row.alias("_row"))
    left = points.select(*by, F.col(at).alias("_at"), F.lit(1).alias("_side"), F.struct(*points.columns).alias("_point"))
    if cuts:
        right = right.withColumn("_range", range_number(F.col("_at"), cuts))
        left = left.withColumn("_range", range_number(F.col("_at"), cuts))
        lasts = right.groupBy(*by, "_range").agg(F.max_by("_row", "_at").alias("_row"))
        # The last row of a range is carried into the ranges up to the next one that has rows, included.
        upto = F.coalesce(F.lead("_range").over(Window.partitionBy(*by).orderBy("_range")), F.lit(len(cuts)))
        lasts = lasts.withColumn("_upto", upto).where(F.col("_range") < len(cuts))
        carried = lasts.select(*by, F.explode(F.sequence(F.col("_range") + 1, "_upto")).alias("_range"), F.lit(None).alias("_at"), F.lit(-1).alias("_side"), "_row")
        right = right.unionByName(carried)
    else:
        right, left = right.withColumn("_range", F.lit(0)), left.withColumn("_range", F.lit(0))
    both = right.unionByName(left, allowMissingColumns=True)
    order = Window.partitionBy(*by, "_range").orderBy(F.col("_at").asc_nulls_first(), "_side").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("_found", F.last("_row", ignorenulls=True).over(order)).where("_side = 1")
    return found.select("_point.*", *[F.col(f"_found.{c}").alias(c) for c in [key, *values]])


def neighbours(table: DataFrame, key: str, before: str | None, after: str | None, by: tuple[str, ...] = ("filter_id",), cuts: list | None = None) -> DataFrame:
    """The rows (distinct keys) with the keys next to their own. A large table is cut into key ranges, whose ends come from a table of one row a range."""
    cuts = cuts_for(key, table) if cuts is None else cuts
    rows = table.withColumn("_range", range_number(F.col(key), cuts))
    order = Window.partitionBy(*by, "_range").orderBy(key)
    near = {before: F.lag(key).over(order), after: F.lead(key).over(order)}
    rows = rows.select(*table.columns, "_range", *[v.alias(k) for k, v in near.items() if k])
    if cuts:
        ranges = Window.partitionBy(*by).orderBy("_range")
        edges = rows.groupBy(*by, "_range").agg(F.min(key).alias("_lo"), F.max(key).alias("_hi"))
        edges = edges.select(*by, "_range", F.lag("_hi").over(ranges).alias("_range_before"), F.lead("_lo").over(ranges).alias("_range_after"))
        rows = rows.join(edges, [*by, "_range"])
        for name, edge in ((before, "_range_before"), (after, "_range_after")):
            if name:
                rows = rows.withColumn(name, F.coalesce(name, edge))
    return rows.select(*table.columns, *[k for k in near if k])
