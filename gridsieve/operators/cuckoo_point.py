"""Baseline: cuckoo filters with four slots a bucket. Insertion moves fingerprints, so a filter is built in
one place; key sets are dealt by hash over shards of bounded size, each a filter of its own."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keyspace import mix, spark_text

SLOTS, LOAD, SHARD, TRIES = 4, 0.95, 1 << 16, 500


def _mixed(x: np.ndarray) -> np.ndarray:
    h = np.atleast_1d(x).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


class Cuckoo:
    def __init__(self, n: int, bits: int):
        need = max(1, int(np.ceil(n / (SLOTS * LOAD))))
        self.buckets = 1 << max(0, (need - 1).bit_length())
        self.bits = bits
        self.table = np.zeros((self.buckets, SLOTS), np.int64)

    def places(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        h = _mixed(keys)
        mark = (h >> np.uint64(40)).astype(np.int64) % ((1 << self.bits) - 1) + 1
        one = (h & np.uint64(self.buckets - 1)).astype(np.int64)
        return mark, one, one ^ self.step(mark)

    def step(self, mark: np.ndarray) -> np.ndarray:
        return (_mixed(np.asarray(mark)) & np.uint64(self.buckets - 1)).astype(np.int64)

    def insert(self, keys: np.ndarray) -> bool:
        draw = np.random.default_rng(1)
        for mark, one, two in zip(*(v.tolist() for v in self.places(keys)), strict=True):
            at = one
            for b in (one, two):
                if (self.table[b] == 0).any():
                    self.table[b, int((self.table[b] == 0).argmax())] = mark
                    break
            else:
                for _ in range(TRIES):
                    s = int(draw.integers(SLOTS))
                    self.table[at, s], mark = mark, int(self.table[at, s])
                    at ^= int(self.step(np.array([mark]))[0])
                    if (self.table[at] == 0).any():
                        self.table[at, int((self.table[at] == 0).argmax())] = mark
                        break
                else:
                    return False
        return True

    def holds(self, keys: np.ndarray) -> np.ndarray:
        mark, one, two = self.places(keys)
        return (self.table[one] == mark[:, None]).any(axis=1) | (self.table[two] == mark[:, None]).any(axis=1)


def shard_of(x: str, shards: int):
    return F.expr(spark_text(f"{mix(f'({x}) % 2147483647', 140)} % {shards}"))


def shards_for(keys: DataFrame) -> int:
    return max(1, -(-keys.count() // SHARD))


def build(keys: DataFrame, bits: int, shards: int | None = None) -> DataFrame:
    """filter_id, shard, buckets, bits, keys, table (32-bit slots)."""

    def make(t: pa.Table) -> pa.Table:
        k = np.sort(t.column("k").to_numpy())
        n = len(k)
        c = Cuckoo(n, bits)
        while not c.insert(k):  # grows until all find a place
            n = 2 * c.buckets * SLOTS
            c = Cuckoo(n, bits)
        return pa.table({"filter_id": [t.column("filter_id")[0].as_py()], "shard": pa.array([t.column("shard")[0].as_py()], pa.int64()), "buckets": pa.array([c.buckets], pa.int64()), "n": pa.array([len(k)], pa.int64()), "slots": pa.array([c.table.astype("<i4").tobytes()], pa.binary())})

    shards = shards or shards_for(keys)
    rows = keys.select("filter_id", shard_of("k", shards).alias("shard"), "k")
    return rows.groupBy("filter_id", "shard").applyInArrow(make, "filter_id string, shard long, buckets long, n long, slots binary")


def probe(tables: DataFrame, points: DataFrame, bits: int, shards: int, at: str = "x") -> DataFrame:
    """points(filter_id, qid, x) with maybe."""

    def look(p: pa.Table, t: pa.Table) -> pa.Table:
        x = p.column(at).to_numpy()
        out = np.zeros(len(x), bool)
        if t.num_rows and len(x):
            c = Cuckoo(1, bits)
            c.buckets = t.column("buckets")[0].as_py()
            c.table = np.frombuffer(t.column("slots")[0].as_py(), "<i4").astype(np.int64).reshape(-1, SLOTS)
            out = c.holds(x)
        return p.drop_columns(["shard"]).append_column("maybe", pa.array(out))

    rows = points.withColumn("shard", shard_of(at, shards))
    schema = points.schema.simpleString()[7:-1].replace(":", " ").replace(",", ", ") + ", maybe boolean"
    return rows.groupBy("filter_id", "shard").cogroup(tables.groupBy("filter_id", "shard")).applyInArrow(look, schema)


def space(n: int, bits: int, semi_sort: bool = False) -> float:
    """Bits per key at the design load; sorted buckets save one bit a slot."""
    return (bits - (1 if semi_sort else 0)) / LOAD
