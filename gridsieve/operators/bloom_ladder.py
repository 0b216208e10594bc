"""Baseline: one Bloom filter for each prefix length; ranges are split into dyadic pieces.

A piece of level j is a prefix k >> j. A hit is confirmed by its children down to level 0, where it is maybe.
Memory per level is a list of bits per key; a level without memory lets everything through.
"""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keyspace import mixed, spark_text
from ..sources.tables import stored
from . import dealt
from .bloom_point import hash_count, hash_text, hashed, looked_up, parted

#: Bytes of packed ladders that may be broadcast; bits of a chunk that is packed at once; pieces that a worker tests at once.
MOST_BROADCAST, CHUNK_BITS, AT_ONCE = 64 << 20, 1 << 23, 1 << 14


def allocate(bits_per_key: float, levels: int, kind: str = "equal") -> list[float]:
    """Bits per key of levels 0..levels-1: equal, bottom (upper levels get one and a half each), or single (level 0 only)."""
    if kind == "single":
        return [bits_per_key] + [0.0] * (levels - 1)
    if kind == "bottom":
        upper = min(1.5, bits_per_key / levels)
        return [bits_per_key - upper * (levels - 1)] + [upper] * (levels - 1)
    return [bits_per_key / levels] * levels


def tune(keys: DataFrame, sample: DataFrame, bits_per_key: float, levels: int) -> tuple[str, list[float]]:
    """The split with the fewest false positives on a small sample of queries (filter_id, qid, p, q, truth)."""
    found = []
    for kind in ("single", "equal", "bottom", "two"):
        split = [bits_per_key * 0.8] + [0.0] * (levels // 2 - 1) + [bits_per_key * 0.2] + [0.0] * (levels - levels // 2 - 1) if kind == "two" else allocate(bits_per_key, levels, kind)
        wrong = probe(build(keys, split), sample, split).where("maybe and not truth").count()
        found.append((wrong, kind, split))
    return min(found, key=lambda x: x[0])[1:]


def build(keys: DataFrame, split: list[float]) -> DataFrame:
    """filter_id, level, m, pos: the set bits of every level that has memory."""
    n = keys.groupBy("filter_id").agg(F.count(F.lit(1)).alias("n"))
    parts = []
    for j, b in enumerate(split):
        if b:
            prefixes = keys.select("filter_id", F.shiftright("k", j).alias("v")).distinct().join(n, "filter_id").withColumn("m", F.ceil(F.col("n") * b).cast("long"))
            pos = F.array(*[F.expr(spark_text(hash_text(f"v + {j}", i, "m"))) for i in range(hash_count(b))])
            parts.append(prefixes.select("filter_id", F.lit(j).alias("level"), "m", F.explode(pos).alias("pos")).distinct())
    return reduce(DataFrame.unionByName, parts)


def cover(queries: DataFrame, levels: int) -> DataFrame:
    """The dyadic pieces (level, v) of each query: at most two a level, all that is left at the top."""
    top = levels - 1
    pieces = []
    for j in range(levels):
        low, high = f"((p + {(1 << j) - 1}) div {1 << j})", f"((q + 1) div {1 << j} - 1)"
        if j == top:
            expr = f"CASE WHEN {low} <= {high} THEN sequence({low}, {high}) ELSE array() END"
        else:
            left = f"CASE WHEN {low} <= {high} AND {low} % 2 = 1 THEN array({low}) ELSE array() END"
            right = f"CASE WHEN {low} <= {high} AND {high} % 2 = 0 THEN array({high}) ELSE array() END"
            expr = f"array_distinct(concat({left}, {right}))"
        pieces.append(F.expr(f"transform({expr}, v -> named_struct('level', {j}, 'v', CAST(v AS BIGINT)))"))
    return queries.select(*queries.columns, F.inline(F.concat(*pieces)))


def probe(bits: DataFrame, queries: DataFrame, split: list[float], confirm: bool = True) -> DataFrame:
    """queries(filter_id, qid, p, q, ...) with maybe; one round a level, from the top."""
    levels = len(split)
    pieces = cover(queries.select("filter_id", "qid", "p", "q"), levels).select("filter_id", "qid", "level", "v")
    m = bits.select("filter_id", "level", "m").distinct()
    hits, final = None, []
    for j in reversed(range(levels)):
        here = pieces.where(F.col("level") == j).select("filter_id", "qid", "v")
        if hits is not None and confirm:
            here = here.union(hits.select("filter_id", "qid", F.explode(F.array(2 * F.col("v"), 2 * F.col("v") + 1)).alias("v")))
        if split[j]:
            pos = F.array_distinct(F.array(*[F.expr(spark_text(hash_text(f"v + {j}", i, "m"))) for i in range(hash_count(split[j]))]))
            rows = here.distinct().join(m.where(F.col("level") == j).select("filter_id", "m"), "filter_id").withColumn("pos", F.explode(pos))
            rows = rows.join(bits.where(F.col("level") == j).select("filter_id", "pos", F.lit(1).alias("_in")), ["filter_id", "pos"], "left")
            here = rows.groupBy("filter_id", "qid", "v").agg(F.count("_in").alias("_h"), F.count(F.lit(1)).alias("_n")).where("_h = _n").select("filter_id", "qid", "v")
        hits = here
        if not confirm or j == 0:
            final.append(here.select("filter_id", "qid"))
    yes = reduce(DataFrame.union, final).distinct().withColumn("_yes", F.lit(True))
    return queries.join(yes, ["filter_id", "qid"], "left").select(*queries.columns, F.col("_yes").isNotNull().alias("maybe"))


# ---- packed form: the bits of all filters as one array, broadcast and probed in the workers


def pack(keys: DataFrame, split: list[float]) -> DataFrame:
    """filter_id, level, m, chunk, low, bits: the bits of ``build`` as byte strings, from position low of a level on.

    Words of 64 bits are set where keys are read and united by a sum, so a filter of any size is no one task.
    """
    n = keys.groupBy("filter_id").agg(F.count(F.lit(1)).alias("n"))
    sizes = F.array(*[F.ceil(F.col("n") * b).cast("long") for b in split])

    def words(batches):
        for t in batches:
            if not t.num_rows:
                continue
            names = t.column("filter_id").dictionary_encode()
            code, k = names.indices.to_numpy(), t.column("k").to_numpy()
            m = np.asarray(t.column("sizes").flatten().to_numpy()).reshape(len(k), -1)
            for j, b in enumerate(split):
                if not b:
                    continue
                pos = np.concatenate([hashed((k >> j) + j, i, m[:, j]) for i in range(hash_count(b))])
                row = np.tile(np.arange(len(k)), hash_count(b))
                at = np.lexsort((pos >> 6, code[row]))
                pos, row = pos[at], row[at]
                first = np.flatnonzero(np.append(True, (np.diff(pos >> 6) != 0) | (np.diff(code[row]) != 0)))
                bits = np.bitwise_or.reduceat(np.left_shift(np.int64(1), pos & 63), first)
                yield pa.RecordBatch.from_arrays([names.dictionary.take(pa.array(code[row[first]])), pa.array(np.full(len(first), j, np.int32)), pa.array(m[row[first], j]), pa.array(pos[first] >> 6), pa.array(bits)], names=["filter_id", "level", "m", "word", "bits"])

    def united(t: pa.Table) -> pa.Table:
        word, bits = t.column("word").to_numpy(), t.column("bits").to_numpy()
        out = np.zeros(int(word.max() - word.min()) + 1, "<i8")
        out[word - word.min()] = bits
        one = lambda c: [t.column(c)[0].as_py()]
        return pa.table({"filter_id": one("filter_id"), "level": pa.array(one("level"), pa.int32()), "m": one("m"), "chunk": one("chunk"), "low": [int(word.min()) * 64], "bits": pa.array([out.tobytes()], pa.binary())})

    rows = keys.select("filter_id", "k").join(n, "filter_id").select("filter_id", "k", sizes.alias("sizes"))
    rows = rows.mapInArrow(words, "filter_id string, level int, m long, word long, bits long").groupBy("filter_id", "level", "m", "word").agg(F.bit_or("bits").alias("bits"))
    rows = rows.withColumn("chunk", F.floor(F.col("word") / (CHUNK_BITS // 64)))
    return rows.groupBy("filter_id", "level", "chunk").applyInArrow(united, "filter_id string, level int, m long, chunk long, low long, bits binary")


class PackedLadder:
    """All filters' bits in one array; a level of a filter has a place there, and its number of bits."""

    def __init__(self, rows: pa.Table, split: list[float]):
        self.split = list(split)
        names = rows.column("filter_id").combine_chunks().dictionary_encode()
        self.names = names.dictionary.to_pylist()
        filters, levels = names.indices.to_numpy(), rows.column("level").to_numpy()
        low, payloads = rows.column("low").to_numpy(), rows.column("bits").to_pylist()
        self.m, start, end = (np.zeros((len(self.names), len(split)), np.int64) for _ in range(3))
        self.m[filters, levels] = rows.column("m").to_numpy()
        np.minimum.at(start, (filters, levels), low)  # negative keys have negative positions
        np.maximum.at(end, (filters, levels), low + 8 * np.array([len(b) for b in payloads], np.int64))
        end = np.maximum(end, (self.m + 7) >> 3 << 3)  # so that keys that aren't negative need no check of their places
        size = (end - start) >> 3
        at = (np.cumsum(size.ravel()) - size.ravel()).reshape(size.shape)
        self.bits = np.zeros(int(size.sum()), np.uint8)
        for f, j, x, b in zip(filters, levels, low, payloads):
            place = at[f, j] + ((x - start[f, j]) >> 3)
            self.bits[place : place + len(b)] = np.frombuffer(b, np.uint8)
        self.start, self.end = start, end
        self.base, self.mask = at * 8 - start, np.left_shift(1, np.arange(8)).astype(np.uint8)

    @staticmethod
    def of(keys: list[np.ndarray], split: list[float]) -> PackedLadder:
        """The ladders of filters numbered as their keys, which are at hand."""
        f, k = np.repeat(np.arange(len(keys)), [len(k) for k in keys]), np.concatenate(keys)
        rows = []
        for j, b in enumerate(split):
            if b:
                m = np.array([math.ceil(len(k) * b) for k in keys], np.int64)
                low = -((m + 7) // 8 * 8) if k.min() < 0 else np.zeros_like(m)  # negative keys have negative positions
                size = (m - low + 7) // 8 * 8
                base, bits = np.cumsum(size) - size, np.zeros(int(size.sum()), np.uint8)
                for i in range(hash_count(b)):
                    bits[base[f] + hashed((k >> j) + j, i, m[f]) - low[f]] = 1
                data = np.packbits(bits, bitorder="little").tobytes()
                rows += [(str(n), j, int(m[n]), int(low[n]), data[base[n] // 8 : (base[n] + size[n]) // 8]) for n in range(len(keys))]
        return PackedLadder(pa.table(dict(zip(("filter_id", "level", "m", "low", "bits"), map(list, zip(*rows))))), split)

    def having(self, f: np.ndarray, j: int, x: np.ndarray, upper: dict) -> np.ndarray:
        """Which of the prefixes x of level j are in their filters f."""
        at, m, base = np.arange(len(x)), self.m[:, j][f], self.base[:, j][f]
        low, high = parted(x + j)
        signed = len(x) > 0 and (low.min() < 0 or high.min() < 0)
        for i in range(hash_count(self.split[j])):
            pos = np.fmod(mixed(low, 100 + 2 * i) + looked_up(high, 101 + 2 * i, upper), m)
            place = base + pos
            if signed:
                known = (pos >= self.start[f[at], j]) & (pos < self.end[f[at], j])
                place[~known] = 0
            inside = self.bits[place >> 3] & self.mask[place & 7] != 0
            inside = np.flatnonzero(inside & known if signed else inside)
            at, m, base, low, high = (v[inside] for v in (at, m, base, low, high))
        return at

    def maybe(self, f: np.ndarray, p: np.ndarray, q: np.ndarray, confirm: bool = True) -> np.ndarray:
        """Of ranges [p, q] in filters numbered f: the pieces of ``cover``, each with its children down to level 0."""
        yes, top, upper = np.zeros(len(f), bool), len(self.split) - 1, {}

        def descend(j: int, rows: np.ndarray, v: np.ndarray) -> None:
            for s in range(0, len(rows), AT_ONCE):
                r, x = rows[s : s + AT_ONCE], v[s : s + AT_ONCE]
                open_ = np.flatnonzero(~yes[r])
                r, x = r[open_], x[open_]
                if self.split[j]:
                    inside = self.having(f[r], j, x, upper)
                    r, x = r[inside], x[inside]
                if j == 0 or not confirm:
                    yes[r] = True
                elif len(r):
                    descend(j - 1, np.repeat(r, 2), np.stack((2 * x, 2 * x + 1), 1).ravel())

        whole = lambda x, n: np.where(x < 0, -(-x // n), x // n)  # noqa: E731  towards zero, as in SQL
        for j in range(top + 1):
            low, high = whole(p + ((1 << j) - 1), 1 << j), whole(q + 1, 1 << j) - 1
            some = np.flatnonzero(low <= high)
            if j < top:
                left, right = some[np.fmod(low[some], 2) == 1], some[np.fmod(high[some], 2) == 0]
                descend(j, np.concatenate((left, right)), np.concatenate((low[left], high[right])))
                continue
            upto = np.cumsum(high[some] - low[some] + 1)
            for s in range(0, int(upto[-1]) if len(some) else 0, AT_ONCE):  # wide ranges have many pieces at the top
                nth = np.arange(s, min(s + AT_ONCE, int(upto[-1])))
                r = np.searchsorted(upto, nth, side="right")
                descend(j, some[r], high[some[r]] - (upto[r] - 1 - nth))
        return yes


def answer(keys: DataFrame, queries: DataFrame, split: list[float], confirm: bool = True) -> DataFrame:
    """queries(filter_id, qid, p, q, ...) with maybe by the ladders of keys(filter_id, k), packed: broadcast or dealt where their bytes allow, else by ``probe``."""
    rows = stored(pack(keys, split), "ladder")
    if (rows.agg(F.sum(F.length("bits"))).first()[0] or 0) > MOST_BROADCAST:
        buckets = dealt.buckets_for(rows, "bits", queries)
        if buckets is None:
            return probe(stored(build(keys, split), "ladder"), queries, split, confirm)

        def maybe(filters: pa.Table, asked: pa.Table) -> np.ndarray:
            if not filters.num_rows or not asked.num_rows:
                return np.zeros(asked.num_rows, bool)
            of = [asked.column(c).to_pandas() for c in ("filter_id", "p", "q")]
            return might_of(PackedLadder(filters, split), *of, confirm)

        return dealt.answer(rows, queries, buckets, maybe)
    return probe_packed(PackedLadder(rows.toArrow(), split), queries, confirm)


def might_of(ladder: PackedLadder, filter_id: pd.Series, p: pd.Series, q: pd.Series, confirm: bool) -> np.ndarray:
    f = pd.Index(ladder.names).get_indexer(filter_id)
    known = (f >= 0) & (p.notna() & q.notna()).to_numpy()
    out = np.zeros(len(f), bool)
    out[known] = ladder.maybe(f[known], p[known].to_numpy(np.int64), q[known].to_numpy(np.int64), confirm)
    return out


def probe_packed(ladder: PackedLadder, queries: DataFrame, confirm: bool = True) -> DataFrame:
    """queries(filter_id, qid, p, q, ...) with maybe; each worker holds the broadcast ladder once."""
    shared = queries.sparkSession.sparkContext.broadcast(ladder)

    @F.pandas_udf("boolean")
    def might(filter_id: pd.Series, p: pd.Series, q: pd.Series) -> pd.Series:
        return pd.Series(might_of(shared.value, filter_id, p, q, confirm))

    return queries.select(*queries.columns, might("filter_id", F.col("p").cast("long"), F.col("q").cast("long")).alias("maybe"))
