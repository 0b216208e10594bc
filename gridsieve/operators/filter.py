"""The grid filter: construction, storage and its packed form.

A filter is three tables keyed by filter_id: pieces of the model, segments with their compressed ones, and meta.
All stages partition by filter_id and segment; nothing is collected but single rows of sizes.
"""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, FloatType

from ..functions import codec as codecs
from ..functions.asof import SMALL
from ..sources.tables import leaf_bytes, stored
from . import grid as grids
from . import model

#: Metadata bits of a segment; segments encoded together in one group.
META_BITS, CHUNK = 20, 256
#: Keys of one filter that are ranked in one task; larger filters are ranked by key range.
ONE_TASK = 2_000_000
SEGMENTS = "filter_id string, seg long, ones int, nbits long, codec string, payload binary"


def k_for_budget(bits_per_key: float, beta: int = 100, meta_bits: int = META_BITS, keys_per_piece: int = 1000) -> int:
    """Cells per key that a space budget allows: what is left of it after the code's constant, segments and model, as a power of two's exponent."""
    return max(1, math.floor(2 ** (bits_per_key - 2 - meta_bits / beta - 192 / keys_per_piece)))


@dataclass(frozen=True)
class Settings:
    grid: int
    beta: int | None = 100
    codec: str = "golomb"
    keys_per_piece: int | None = 1000
    numeric: str = "exact"
    edge: str = "clamp"
    dup: bool = False

    @property
    def width(self) -> int:
        return self.grid * self.beta if self.beta else 1 << 62


@dataclass(frozen=True)
class GridFilter:
    settings: Settings
    pieces: DataFrame
    segments: DataFrame
    meta: DataFrame  # filter_id, n, lo, hi, below, above

    def save(self, path: str) -> None:
        self.pieces.write.parquet(f"{path}/pieces")
        self.segments.repartition("filter_id").sortWithinPartitions("filter_id", "seg").write.parquet(f"{path}/segments")
        spark = self.pieces.sparkSession
        self.meta.withColumn("settings", F.lit(json.dumps(self.settings.__dict__))).write.parquet(f"{path}/meta")

    @staticmethod
    def load(spark: SparkSession, path: str) -> GridFilter:
        meta = spark.read.parquet(f"{path}/meta")
        first = meta.select("settings").first()
        settings = Settings(**json.loads(first["settings"])) if first else Settings(1)
        return GridFilter(settings, spark.read.parquet(f"{path}/pieces"), spark.read.parquet(f"{path}/segments"), meta.drop("settings"))

    def stored(self) -> GridFilter:
        """The same filter read from the shared folder: what probes need isn't computed again."""
        from ..sources.tables import shared_path

        path = shared_path(self.pieces.sparkSession, "filter")
        self.save(path)
        return GridFilter.load(self.pieces.sparkSession, path)

    def place(self, points: DataFrame, at: str, out: str) -> DataFrame:
        s = self.settings
        return grids.place(points, self.pieces, s.grid, at, out, s.numeric, s.edge)

    def ones(self) -> DataFrame:
        return decode_segments(self.segments, self.settings)


def encode_segments(ones: DataFrame, settings: Settings) -> DataFrame:
    """ones(filter_id, pos, mult) to SEGMENTS; groups of CHUNK segments are encoded at once."""
    width, dup, grid, beta, codec = settings.width, settings.dup, settings.grid, settings.beta, settings.codec

    def encode(t: pa.Table) -> pa.Table:
        seg, local = t.column("seg").to_numpy(), t.column("local").to_numpy()
        if dup:
            mult = t.column("mult").to_numpy()
            seg, local = np.repeat(seg, mult), np.repeat(local, mult)
        order = np.lexsort((local, seg))
        seg, local = seg[order], local[order]
        names, sizes = np.unique(seg, return_counts=True)
        payloads, nbits = codecs.encode(codec, local, sizes, grid, beta or 1)
        n = len(names)
        return pa.table({"filter_id": pa.array([t.column("filter_id")[0].as_py()] * n), "seg": names, "ones": sizes.astype(np.int32), "nbits": nbits, "codec": pa.array([codec] * n), "payload": pa.array(payloads, pa.binary())})

    rows = ones.withColumn("seg", F.floor(F.col("pos") / F.lit(width)).cast("long") if settings.beta else F.lit(0).cast("long"))
    rows = rows.withColumn("local", F.col("pos") - F.col("seg") * F.lit(width)).withColumn("chunk", F.floor(F.col("seg") / CHUNK))
    return rows.select("filter_id", "chunk", "seg", "local", "mult").groupBy("filter_id", "chunk").applyInArrow(encode, SEGMENTS)


def decode_segments(segments: DataFrame, settings: Settings) -> DataFrame:
    """filter_id, pos, mult of all segments; the inverse of encode_segments."""
    width, grid, beta = settings.width, settings.grid, settings.beta or 1

    def decode(batches):
        for b in batches:
            sizes = b.column("ones").to_numpy().astype(np.int64)
            if not len(sizes):
                continue
            local = codecs.decode(b.column("codec")[0].as_py(), b.column("payload").to_pylist(), sizes, grid, beta)
            pos = np.repeat(b.column("seg").to_numpy(), sizes) * (width if settings.beta else 0) + local
            yield pa.RecordBatch.from_arrays([b.column("filter_id").take(pa.array(np.repeat(np.arange(len(sizes)), sizes))), pa.array(pos)], names=["filter_id", "pos"])

    rows = segments.select("filter_id", "seg", "ones", "codec", "payload").mapInArrow(decode, "filter_id string, pos long")
    return grids.ones(rows)


def running(rows: DataFrame, chunk, order: str, sums: dict) -> DataFrame:
    """Running sums within filter_id in two levels: inside chunks, and over the chunks' totals before them."""
    rows = rows.withColumn("_chunk", chunk)
    totals = rows.groupBy("filter_id", "_chunk").agg(*[F.sum(v).alias(f"_t_{k}") for k, v in sums.items()])
    before = Window.partitionBy("filter_id").orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("filter_id", "_chunk", *[F.coalesce(F.sum(f"_t_{k}").over(before), F.lit(0)).alias(f"_t_{k}") for k in sums])
    within = Window.partitionBy("filter_id", "_chunk").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.select("*", *[F.sum(v).over(within).alias(f"_w_{k}") for k, v in sums.items()]).join(totals, ["filter_id", "_chunk"])
    return rows.select(*[c for c in rows.columns if c[0] != "_"], *[(F.col(f"_w_{k}") + F.col(f"_t_{k}")).cast("long").alias(k) for k in sums])


def build_filter(keys: DataFrame, grid: int | None = None, bits_per_key: float | None = None, **settings) -> GridFilter:
    """keys(filter_id, k) to a filter: rank, fit, place, ones, segments, codes. Keys are whole numbers; see ``keyspace.float_key`` for others."""
    if isinstance(keys.schema["k"].dataType, (DoubleType, FloatType)):
        raise TypeError("keys of a filter are whole numbers: encode floating-point keys and ends of queries with keyspace.float_key")
    base = Settings(1, **settings)
    grid = grid or k_for_budget(bits_per_key, base.beta or 10**9, keys_per_piece=base.keys_per_piece or 10**9)
    s = replace(base, grid=grid)
    largest = 0
    if leaf_bytes(keys) >= SMALL:
        largest = keys.groupBy("filter_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    ranked = model.rank_keys(keys, "window" if largest <= ONE_TASK else "bucketed", max(64, largest // ONE_TASK))
    if largest > ONE_TASK:  # ranks are read twice
        ranked = stored(ranked, "ranked")
    pieces = model.fit_spline(ranked, s.keys_per_piece)
    cells = grids.ones(grids.place_ranked(ranked, pieces, grid, s.keys_per_piece, s.numeric))
    segments = encode_segments(cells, s)
    segments = running(segments, F.floor(F.col("seg") / 4096), "seg", {"nonempty_idx": F.lit(1), "ones_upto": F.col("ones")})
    meta = pieces.groupBy("filter_id").agg(F.max("n").alias("n"), F.min("x0").alias("lo"), F.max("x1").alias("hi")).withColumn("below", F.lit(False)).withColumn("above", F.lit(False))
    return GridFilter(s, pieces, segments, meta)


# ---- packed form: one byte string a filter, for broadcast and SQL functions


def pack_filter(settings: Settings, pieces: dict[str, np.ndarray], segs: dict) -> bytes:
    """Header, knots (x, rank) and segments of one filter."""
    order = np.argsort(pieces["piece"])
    x = np.append(pieces["x0"][order], pieces["x1"][order][-1])
    c = np.append(pieces["c0"][order], pieces["c1"][order][-1])
    order = np.argsort(segs["seg"])
    payloads = [segs["payload"][i] for i in order]
    head = json.dumps({"settings": settings.__dict__, "n": int(pieces["n"][0]), "knots": len(x), "segments": len(order)}).encode()
    parts = [x.astype("<i8"), c.astype("<i8"), np.asarray(segs["seg"])[order].astype("<i8"), np.asarray(segs["ones"])[order].astype("<i4"), np.array([len(p) for p in payloads], "<i4")]
    return len(head).to_bytes(4, "little") + head + b"".join(p.tobytes() for p in parts) + b"".join(payloads)


def pack_keys(settings: Settings, k: np.ndarray) -> bytes:
    """The packed filter of ascending distinct keys that are at hand, as ``build_filter`` and ``packed`` give it: for blocks."""
    n, grid, width, piece = len(k), settings.grid, settings.width, settings.keys_per_piece or len(k)
    c = np.append(np.arange(0, max(n - 1, 1), piece), n - 1)
    x, at = k[c], np.minimum(np.arange(n) // piece, len(c) - 2)
    pos = codecs.exact_cells(k, x[at], x[at + 1], c[at], c[at + 1], grid)
    pos = pos if settings.dup else np.unique(pos)
    seg = pos // width if settings.beta else np.zeros_like(pos)
    names, sizes = np.unique(seg, return_counts=True)
    payloads, _ = codecs.encode(settings.codec, pos - seg * width, sizes, grid, settings.beta or 1)
    pieces = {"piece": np.arange(len(c) - 1), "x0": x[:-1], "x1": x[1:], "c0": c[:-1], "c1": c[1:], "n": np.full(len(c) - 1, n)}
    return pack_filter(settings, pieces, {"seg": names, "ones": sizes, "payload": payloads})


class PackedFilter:
    """A packed filter ready for probes: knots, and the sorted ones of its segments (decoded once)."""

    def __init__(self, data: bytes, decoded: bool = True):
        n = int.from_bytes(data[:4], "little")
        head = json.loads(data[4 : 4 + n])
        self.settings, self.n = Settings(**head["settings"]), head["n"]
        at = 4 + n

        def take(count: int, kind: str) -> np.ndarray:
            nonlocal at
            out = np.frombuffer(data, kind, count, at)
            at += out.nbytes
            return out.astype(np.int64)

        self.x, self.c = take(head["knots"], "<i8"), take(head["knots"], "<i8")
        seg, sizes, widths = take(head["segments"], "<i8"), take(head["segments"], "<i4"), take(head["segments"], "<i4")
        payloads = []
        for w in widths.tolist():
            payloads.append(data[at : at + w])
            at += w
        self.codes = seg, sizes, payloads
        if decoded:
            self.decode([self])
        self.nbytes = 8 * int(sizes.sum()) + self.x.nbytes + self.c.nbytes + len(data)

    @staticmethod
    def several(every: list[bytes]) -> list[PackedFilter]:
        """Filters of like settings, whose segments are decoded together."""
        filters = [PackedFilter(data, decoded=False) for data in every]
        PackedFilter.decode(filters)
        return filters

    @staticmethod
    def decode(filters: list[PackedFilter]) -> None:
        s = filters[0].settings
        seg, sizes = (np.concatenate([f.codes[i] for f in filters]) for i in (0, 1))
        local = codecs.decode(s.codec, [p for f in filters for p in f.codes[2]], sizes, s.grid, s.beta or 1)
        ones = np.repeat(seg, sizes) * (s.width if s.beta else 0) + local
        ends = np.cumsum([f.codes[1].sum() for f in filters])
        for f, part in zip(filters, np.split(ones, ends[:-1])):
            f.ones = part
            del f.codes

    def cells(self, x: np.ndarray) -> np.ndarray:
        s = self.settings
        j = np.clip(np.searchsorted(self.x, x, side="right") - 1, 0, max(0, len(self.x) - 2))
        k = np.minimum(j + 1, len(self.x) - 1)
        inside = np.clip(x, self.x[0], self.x[-1])
        if s.numeric == "double":
            far = lambda a, b: (a.view(np.uint64) - b.view(np.uint64)).astype(np.float64)
            slope = (self.c[k] - self.c[j]) * float(s.grid) / np.where(self.x[k] > self.x[j], far(self.x[k], self.x[j]), 1)
            pos = np.minimum(self.c[k] * s.grid, self.c[j] * s.grid + np.floor(far(inside, self.x[j]) * slope).astype(np.int64))
        else:
            pos = codecs.exact_cells(inside, self.x[j], self.x[k], self.c[j], self.c[k], s.grid)
        clamp = s.edge == "clamp"
        pos = np.where(x < self.x[0], 0 if clamp else -1, pos)
        return np.where(x > self.x[-1], self.n * s.grid - (1 if clamp else 0), pos)

    def might_contain(self, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        a, b = self.cells(p), self.cells(q)
        at = np.searchsorted(self.ones, a)
        return (p <= q) & (at < len(self.ones)) & (self.ones[np.minimum(at, len(self.ones) - 1)] <= b)


def packed(f: GridFilter) -> DataFrame:
    """filter_id, packed: one byte string a filter (blocks and groups; a giant filter stays in segments)."""
    settings = f.settings

    def pack(pieces: pa.Table, segs: pa.Table) -> pa.Table:
        if not pieces.num_rows or not segs.num_rows:
            return pa.table({"filter_id": pa.array([], pa.string()), "packed": pa.array([], pa.binary())})
        p = {c: pieces.column(c).to_numpy() for c in ("piece", "x0", "x1", "c0", "c1", "n")}
        s = {"seg": segs.column("seg").to_numpy(), "ones": segs.column("ones").to_numpy(), "payload": segs.column("payload").to_pylist()}
        return pa.table({"filter_id": [pieces.column("filter_id")[0].as_py()], "packed": pa.array([pack_filter(settings, p, s)], pa.binary())})

    left = f.pieces.select("filter_id", "piece", "x0", "x1", "c0", "c1", "n").groupBy("filter_id")
    return left.cogroup(f.segments.select("filter_id", "seg", "ones", "payload").groupBy("filter_id")).applyInArrow(pack, "filter_id string, packed binary")
