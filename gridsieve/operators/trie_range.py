"""Baseline: a compact trie of truncated keys that answers ranges.

Every key (eight bytes, of either sign) is cut one byte behind the longest prefix that it shares with a neighbour; the
stored prefix stands for an interval of keys, and intervals are disjoint. A range is maybe when it meets one.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.asof import asof, neighbours
from ..functions.keyspace import mix, spark_text

EDGE_BITS = 10


def shared_bytes(a: Column, b: Column) -> Column:
    """Length of the common byte prefix, 0 without a neighbour."""
    same = [F.when(F.shiftright(a, 8 * j) == F.shiftright(b, 8 * j), 1).otherwise(0) for j in range(1, 8)]
    total = same[0]
    for s in same[1:]:
        total = total + s
    return F.when(b.isNull(), 0).otherwise(total)


def build(ranked_or_keys: DataFrame, suffix: str = "none", bits: int = 0) -> DataFrame:
    """filter_id, k, depth (bytes kept), lo, hi, tag (hash suffix)."""
    k = F.col("k")
    depth = 1 + F.greatest(shared_bytes(k, F.col("_before")), shared_bytes(k, F.col("_after")))
    free = 64 - 8 * F.col("depth") - (bits if suffix == "real" else 0)
    rows = neighbours(ranked_or_keys.select("filter_id", "k"), "k", "_before", "_after").withColumn("depth", depth).withColumn("_free", F.greatest(F.lit(0), free))
    size = F.pow(F.lit(2), F.col("_free")).cast("long")
    tag = F.expr(spark_text(f"{mix('k % 2147483647', 90)} % {1 << bits}")) if suffix == "hash" else F.lit(0)
    return rows.select("filter_id", "k", "depth", (k - F.pmod(k, size)).alias("lo"), (k - F.pmod(k, size) + (size - 1)).alias("hi"), tag.cast("long").alias("tag"))


def probe(trie: DataFrame, queries: DataFrame, suffix: str = "none", bits: int = 0) -> DataFrame:
    """queries(filter_id, ..., p, q) with maybe. A hash suffix is compared for points only."""
    found = asof(queries, trie.select("filter_id", F.col("lo").alias("_lo"), F.col("hi").alias("_hi"), "tag"), "q", "_lo", ["_hi", "tag"])
    maybe = F.coalesce((F.col("_hi") >= F.col("p")) & (F.col("p") <= F.col("q")), F.lit(False))
    if suffix == "hash":
        maybe = maybe & ((F.col("p") < F.col("q")) | (F.col("tag") == F.expr(spark_text(f"{mix('p % 2147483647', 90)} % {1 << bits}"))))
    return found.select(*queries.columns, maybe.alias("maybe"))


def depths(keys: DataFrame, cuts: list | None = None) -> DataFrame:
    """filter_id, k, depth, and both of the key after it: what the intervals of any real suffix follow from."""
    rows = neighbours(keys.select("filter_id", "k"), "k", "_before", "_after", cuts=cuts)
    after = neighbours(rows.select("filter_id", F.col("_after").alias("k")).where("k is not null"), "k", None, "_beyond", cuts=cuts)
    depth = lambda k, a, b: 1 + F.greatest(shared_bytes(k, a), shared_bytes(k, b))
    rows = rows.withColumn("depth", depth(F.col("k"), F.col("_before"), F.col("_after")))
    after = after.select("filter_id", F.col("k").alias("_after"), "_beyond")
    rows = rows.join(after, ["filter_id", "_after"], "left")
    return rows.select("filter_id", "k", "depth", F.col("_after").alias("after"), depth(F.col("_after"), F.col("k"), F.col("_beyond")).alias("after_depth"))


def probe_suffixes(trie: DataFrame, queries: DataFrame, suffixes: list[int], cuts: list | None = None, truth: bool = False) -> DataFrame:
    """queries(filter_id, ..., p, q) with maybe_0, maybe_1, ... for tries with so many bits of real suffix, by one as-of lookup, which gives the truth too.

    An interval holds its key and no other's, so that only those of the last key up to q and of the one after it can meet a range.
    """
    first = trie.groupBy("filter_id").agg(F.min_by(F.struct("k", "depth"), "k").alias("_first"))
    rows = asof(queries, trie.select("filter_id", F.col("k").alias("_k"), F.col("depth").alias("_d"), F.col("after").alias("_n"), F.col("after_depth").alias("_nd")), "q", "_k", ["_d", "_n", "_nd"], cuts=cuts)
    rows = rows.join(F.broadcast(first), "filter_id", "left")  # one row a filter
    none = F.col("_k").isNull()
    k, d = F.col("_k"), F.col("_d")
    n, nd = F.when(none, F.col("_first.k")).otherwise(F.col("_n")), F.when(none, F.col("_first.depth")).otherwise(F.col("_nd"))
    out = [F.coalesce((k >= F.col("p")) & (F.col("p") <= F.col("q")), F.lit(False)).alias("truth")] if truth else []
    for i, bits in enumerate(suffixes):
        size = lambda depth: F.pow(F.lit(2), F.greatest(F.lit(0), 64 - 8 * depth - bits)).cast("long")  # noqa: B023, E731
        hit = F.coalesce(k - F.pmod(k, size(d)) + (size(d) - 1) >= F.col("p"), F.lit(False)) | F.coalesce(n - F.pmod(n, size(nd)) <= F.col("q"), F.lit(False))
        out.append((F.coalesce(F.col("p") <= F.col("q"), F.lit(False)) & hit).alias(f"maybe_{i}"))
    return rows.select(*queries.columns, *out)


def shared(k: np.ndarray) -> np.ndarray:
    """``shared_bytes`` of ascending keys with the key before each, and 0 at either end."""
    same = np.zeros(len(k) + 1, np.int64)
    for j in range(1, 8):
        same[1:-1] += (k[1:] >> 8 * j) == (k[:-1] >> 8 * j)
    return same


def intervals(k: np.ndarray, bits: int, same: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """lo and hi of ``build`` with a real suffix, for ascending distinct keys of one filter that are at hand."""
    same = shared(k) if same is None else same
    free = np.maximum(0, 64 - 8 * (1 + np.maximum(same[:-1], same[1:])) - bits)
    low = k >> free << free
    return low, low + ((np.int64(1) << free) - 1)


def space(trie: DataFrame, suffix_bits: int = 0) -> DataFrame:
    """filter_id, n, edges, bits: distinct prefixes of every kept length, EDGE_BITS each, and the suffixes."""
    levels = trie.select("filter_id", "k", F.explode(F.sequence(F.lit(1), F.col("depth"))).alias("level"))
    prefixes = levels.select("filter_id", "level", F.expr("shiftright(k, 64 - 8 * level)").alias("prefix")).distinct()
    edges = prefixes.groupBy("filter_id").agg(F.count(F.lit(1)).alias("edges"))
    n = trie.groupBy("filter_id").agg(F.count(F.lit(1)).alias("n"))
    return n.join(edges, "filter_id").select("filter_id", "n", "edges", (EDGE_BITS * F.col("edges") + suffix_bits * F.col("n")).alias("bits"))
