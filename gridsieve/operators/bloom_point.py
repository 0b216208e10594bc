"""Baseline: a Bloom filter for points, its bits a table of set positions."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keyspace import P, mix, mixed, spark_text


#: Values in a table of mixed upper halves.
MOST_LOOKED_UP = 1 << 16


def hash_count(bits_per_key: float) -> int:
    return max(1, round(bits_per_key * math.log(2)))


def hash_text(x: str, i: int, m: str) -> str:
    """SQL text of the i-th position of x modulo m; both halves of the key take part."""
    return f"(({mix(f'({x}) % {P}', 100 + 2 * i)} + {mix(f'({x}) // {P}', 101 + 2 * i)}) % ({m}))"


def hashed(x: np.ndarray, i: int, m: np.ndarray) -> np.ndarray:
    """The positions of ``hash_text`` as arrays; divisions go towards zero, as in SQL."""
    low, high = parted(x)
    return np.fmod(mixed(low, 100 + 2 * i) + mixed(high, 101 + 2 * i), m)


def parted(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Both halves of keys, of which ``hashed`` mixes each."""
    low = np.fmod(x, P)
    return low, (x - low) // P


def looked_up(high: np.ndarray, i: int, tables: dict) -> np.ndarray:
    """``mixed`` by a table of the values that occur, where they lie close together."""
    if not len(high):
        return high
    low, top = int(high.min()), int(high.max()) + 1
    first, table = tables.get(i, (low, ()))
    if low < first or top > first + len(table):
        first, top = min(low, first), max(top, first + len(table))
        if top - first > MOST_LOOKED_UP:
            return mixed(high, i)
        table = mixed(np.arange(first, top), i)
        tables[i] = first, table
    return table[high - first]


def positions(x: str, h: int, m: str):
    return F.array(*[F.expr(spark_text(hash_text(x, i, m))) for i in range(h)])


def sizes(keys: DataFrame, bits_per_key: float) -> DataFrame:
    """filter_id, m: the filter's number of bits."""
    return keys.groupBy("filter_id").agg(F.ceil(F.count(F.lit(1)) * bits_per_key).cast("long").alias("m"))


def build(keys: DataFrame, bits_per_key: float, h: int | None = None) -> DataFrame:
    """filter_id, m, pos: the set bits."""
    h = h or hash_count(bits_per_key)
    rows = keys.select("filter_id", "k").join(sizes(keys, bits_per_key), "filter_id")
    return rows.select("filter_id", "m", F.explode(positions("k", h, "m")).alias("pos")).distinct()


def probe(bits: DataFrame, points: DataFrame, bits_per_key: float, h: int | None = None, at: str = "x") -> DataFrame:
    """points(filter_id, qid, x) with maybe: all positions set."""
    h = h or hash_count(bits_per_key)
    m = bits.groupBy("filter_id").agg(F.max("m").alias("m"))
    rows = points.join(m, "filter_id").withColumn("pos", F.explode(F.array_distinct(positions(at, h, "m"))))
    hit = rows.join(bits.select("filter_id", "pos", F.lit(1).alias("_in")), ["filter_id", "pos"], "left")
    return hit.groupBy(*points.columns).agg((F.count("_in") == F.count(F.lit(1))).alias("maybe"))


def probe_range_naive(bits: DataFrame, queries: DataFrame, bits_per_key: float, h: int | None = None) -> DataFrame:
    """queries(filter_id, qid, p, q) with maybe: every number in the range is a point probe."""
    points = queries.withColumn("x", F.explode(F.sequence("p", "q")))
    return probe(bits, points, bits_per_key, h).groupBy(*queries.columns).agg(F.bool_or("maybe").alias("maybe"))


def spark_filter(keys: DataFrame, fpp: float):
    """Spark's own Bloom filter over k (a JVM object of size fixed by n and fpp)."""
    n = keys.count()
    return keys._jdf.stat().bloomFilter("k", max(1, n), fpp)
