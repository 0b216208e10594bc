"""Probe engines: might any key lie in [p, q]?

``asof``     predecessor of the right cell among all ones, a sort-merge of queries and ones;
``segment``  decodes the two boundary segments only, what lies between follows from running counts of non-empty ones;
``arrow``    packed filters of a checked size, broadcast and probed as arrays in the workers.
A null endpoint, or p > q, is never maybe.
"""

from __future__ import annotations

import collections

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import codec as codecs
from ..functions.asof import ROWS_A_RANGE, SMALL, asof, range_number, splitters
from ..sources.tables import leaf_bytes, stored
from . import dealt
from .filter import GridFilter, PackedFilter, packed
from .model import rank_keys

#: Bytes of packed filters that may be broadcast, and of decoded ones that a worker holds.
MOST_BROADCAST, MOST_HELD = 64 << 20, 256 << 20


def cells_of(f: GridFilter, queries: DataFrame) -> DataFrame:
    """queries(filter_id, ..., p, q) with cells a and b."""
    return f.place(f.place(queries, "p", "a"), "q", "b")


def probe_ones(placed: DataFrame, ones: DataFrame) -> DataFrame:
    """placed(filter_id, ..., a, b) with maybe: whether a one lies in [a, b]."""
    columns = [c for c in placed.columns if c not in ("a", "b")]
    found = asof(placed, ones.select("filter_id", F.col("pos").alias("_one")), "b", "_one", [])
    return found.select(*columns, F.coalesce((F.col("_one") >= F.col("a")) & (F.col("p") <= F.col("q")), F.lit(False)).alias("maybe"))


def probe_asof(f: GridFilter, queries: DataFrame) -> DataFrame:
    return probe_ones(cells_of(f, queries), f.ones())


def probe_segment(f: GridFilter, queries: DataFrame) -> DataFrame:
    s, width = f.settings, f.settings.width
    columns = queries.columns
    rows = cells_of(f, queries).withColumn("sa", F.floor(F.col("a") / F.lit(width)).cast("long")).withColumn("sb", F.floor(F.col("b") / F.lit(width)).cast("long"))
    side = lambda x: f.segments.select("filter_id", F.col("seg").alias(f"seg_{x}"), F.col("nonempty_idx").alias(f"idx_{x}"), F.col("ones").alias(f"ones_{x}"), F.col("payload").alias(f"payload_{x}"))
    # Few segments are looked up by many queries: the as-of carries numbers, payloads join by equality after it.
    for x, at in (("a", "sa"), ("b", "sb")):
        rows = asof(rows, side(x).select("filter_id", f"seg_{x}", f"idx_{x}"), at, f"seg_{x}", [f"idx_{x}"])
        rows = rows.join(side(x).select("filter_id", F.col(f"seg_{x}").alias("_s"), f"ones_{x}", f"payload_{x}").withColumnRenamed("filter_id", "_f"), (F.col("filter_id") == F.col("_f")) & (F.col(at) == F.col("_s")), "left").drop("_f", "_s")
    before_b = F.coalesce("idx_b", F.lit(0)) - F.when(F.col("seg_b") == F.col("sb"), 1).otherwise(0)
    rows = rows.withColumn("between", (F.col("sb") > F.col("sa")) & (before_b - F.coalesce("idx_a", F.lit(0)) > 0))
    rows = rows.select(*columns, "a", "b", "sa", "sb", "between", "ones_a", "payload_a", "ones_b", "payload_b")
    codec, grid, beta = s.codec, s.grid, s.beta or 1

    def extremes(batch, x: str, bound: np.ndarray, first: bool) -> np.ndarray:
        """Of each row's segment: the least one >= bound (first), or the least one at all."""
        has = pc.is_valid(batch.column(f"ones_{x}")).to_numpy(zero_copy_only=False)
        out = np.full(len(has), np.iinfo(np.int64).max)
        if has.any():
            n = batch.column(f"ones_{x}").drop_null().to_numpy().astype(np.int64)
            payloads = batch.column(f"payload_{x}").drop_null().to_pylist()
            local = codecs.decode(codec, payloads, n, grid, beta)
            row = np.repeat(np.flatnonzero(has), n)
            good = local >= bound[row] if first else np.ones(len(row), bool)
            np.minimum.at(out, row[good], local[good])
        return out

    def combine(batches):
        for t in batches:
            if not t.num_rows:
                continue
            # Cells stay whole numbers: doubles would round those beyond 2^53 and could lose a key.
            known = pc.and_(pc.is_valid(t.column("a")), pc.is_valid(t.column("b"))).to_numpy(zero_copy_only=False)
            a, b, sa, sb = (pc.fill_null(t.column(c), 0).to_numpy(zero_copy_only=False) for c in ("a", "b", "sa", "sb"))
            la, lb = a - sa * width, b - sb * width
            right = extremes(t, "a", la, True)  # least one from a on in a's segment
            left = extremes(t, "b", np.zeros_like(lb), False)
            between = pc.fill_null(t.column("between"), False).to_numpy(zero_copy_only=False)
            same = sa == sb
            hit = np.where(same, right <= lb, (right < width) | (left <= lb) | between)
            yield pa.RecordBatch.from_arrays([*[t.column(c) for c in columns], pa.array(hit & known)], names=[*columns, "maybe"])

    schema = queries.schema.simpleString()[7:-1].replace(":", " ").replace(",", ", ") + ", maybe boolean"
    out = rows.mapInArrow(combine, schema)
    return out.withColumn("maybe", F.col("maybe") & (F.col("p") <= F.col("q")))


_opened: collections.OrderedDict[bytes, PackedFilter] = collections.OrderedDict()
_held = 0


def opened(data: bytes) -> PackedFilter:
    """The filter of these bytes, decoded once a worker: the last ones used are held, up to MOST_HELD bytes."""
    global _held
    if data in _opened:
        _opened.move_to_end(data)
        return _opened[data]
    f = _opened[data] = PackedFilter(data)
    _held += f.nbytes
    while _held > MOST_HELD and len(_opened) > 1:
        _held -= _opened.popitem(last=False)[1].nbytes
    return f


def probe_arrow(f: GridFilter, queries: DataFrame) -> DataFrame:
    """Probes packed filters that each worker holds once, where their bytes allow, and takes the segment engine else.

    Filters travel as a broadcast, not as a column: a column would repeat a filter's bytes for every query.
    """
    rows = packed(f)
    shared = broadcast_filters(rows, queries.sparkSession)
    known = f.meta.select("filter_id")
    if shared is None:
        rows = stored(rows, "packed")
        buckets = dealt.buckets_for(rows, "packed", queries)
        return probe_segment(f, queries) if buckets is None else dealt.answer(rows, queries.join(known, "filter_id", "left_semi").select(*queries.columns), buckets, maybe_of)
    out = queries.join(F.broadcast(known) if len(shared.value) <= 100_000 else known, "filter_id", "left_semi")
    return out.select(*queries.columns, might_by_name(shared)("filter_id", F.col("p").cast("long"), F.col("q").cast("long")).alias("maybe"))


def maybe_of(filters: pa.Table, queries: pa.Table) -> np.ndarray:
    """Answers of a task's queries(filter_id, p, q) by its filters(filter_id, packed), each opened once."""
    out = np.zeros(queries.num_rows, bool)
    known = pc.and_(pc.is_valid(queries.column("p")), pc.is_valid(queries.column("q"))).to_numpy(zero_copy_only=False)
    p, q = (pc.fill_null(queries.column(c), 0).to_numpy().astype(np.int64) for c in ("p", "q"))
    codes = pd.Index(filters.column("filter_id").to_pylist()).get_indexer(queries.column("filter_id").to_pandas())
    order = np.argsort(codes, kind="stable")
    bounds = np.searchsorted(codes[order], np.arange(filters.num_rows + 1))
    for i in range(filters.num_rows):
        at = order[bounds[i] : bounds[i + 1]]
        at = at[known[at]]
        if len(at):
            out[at] = PackedFilter(filters.column("packed")[i].as_py()).might_contain(p[at], q[at])
    return out


def broadcast_filters(rows: DataFrame, spark: SparkSession):
    """A broadcast of rows(filter_id, packed) by name, or None where they are too large for one."""
    rows = rows.persist()
    size = rows.agg(F.coalesce(F.sum(F.length("packed")), F.lit(0))).first()[0]
    shared = spark.sparkContext.broadcast({r["filter_id"]: bytes(r["packed"]) for r in rows.toLocalIterator()}) if size <= MOST_BROADCAST else None
    rows.unpersist()
    return shared


def might_by_name(shared):
    """The function (filter_id, p, q) over broadcast filters: rows carry a name, not a filter's bytes. False for names that aren't there."""

    @F.pandas_udf("boolean")
    def might(filter_id: pd.Series, p: pd.Series, q: pd.Series) -> pd.Series:
        out = np.zeros(len(p), bool)
        known = (filter_id.notna() & p.notna() & q.notna()).to_numpy()
        codes, names = pd.factorize(filter_id)
        for i, name in enumerate(names):
            at = known & (codes == i)
            if name in shared.value:
                out[at] = opened(shared.value[name]).might_contain(p.to_numpy()[at].astype(np.int64), q.to_numpy()[at].astype(np.int64))
        return pd.Series(out)

    return might


def might_contain():
    """The SQL function over a packed column: for filters of blocks, a few kilobytes each."""

    @F.pandas_udf("boolean")
    def grid_might_contain(data: pd.Series, p: pd.Series, q: pd.Series) -> pd.Series:
        out = np.zeros(len(data), bool)
        known = (data.notna() & p.notna() & q.notna()).to_numpy()
        codes, names = pd.factorize(data)
        for i, name in enumerate(names):
            rows = known & (codes == i)
            out[rows] = opened(bytes(name)).might_contain(p.to_numpy()[rows].astype(np.int64), q.to_numpy()[rows].astype(np.int64))
        return pd.Series(out)

    return grid_might_contain


def register(spark: SparkSession, rows: DataFrame | None = None) -> bool:
    """grid_might_contain(packed, p, q); with rows(filter_id, packed) also grid_maybe(filter_id, p, q) over these filters, if they can be broadcast.

    A packed column is repeated for every row, which suits blocks; filters of whole tables are asked by name.
    """
    spark.udf.register("grid_might_contain", might_contain())
    shared = broadcast_filters(rows, spark) if rows is not None else None
    if shared is not None:
        spark.udf.register("grid_maybe", might_by_name(shared))
    return shared is not None


def probe(f: GridFilter, queries: DataFrame, engine: str = "asof") -> DataFrame:
    return {"asof": probe_asof, "segment": probe_segment, "arrow": probe_arrow}[engine](f, queries)


def probe_point(f: GridFilter, points: DataFrame, at: str = "x") -> DataFrame:
    """points(filter_id, x) with maybe: an equality join on the cell."""
    placed = f.place(points, at, "pos")
    return placed.join(f.ones().select("filter_id", "pos", F.lit(True).alias("_in")), ["filter_id", "pos"], "left").select(*points.columns, F.col("_in").isNotNull().alias("maybe"))


def candidates(queries: DataFrame, fences: DataFrame, fences_a_bin: int = 16) -> DataFrame:
    """queries(qid, p, q) x fences(filter_id, lo, hi) that overlap: both sides in bins, then the exact condition.

    Bins are quantiles of the fences' starts, so that each holds as many whatever the keys' distribution; their number follows the number
    of fences. A pair is kept in the first bin that it shares, so it comes once. For single keys instead of fences see ``range_pairs``.
    """
    span = fences.agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).first()
    if span["lo"] is None:
        return queries.crossJoin(F.broadcast(fences.limit(0)))
    low, high = int(span["lo"]), int(span["hi"])
    cuts = splitters(fences, "lo", fences_a_bin)
    number = lambda c: range_number(c, cuts)
    left = queries.where((F.col("q") >= low) & (F.col("p") <= high) & (F.col("p") <= F.col("q"))).withColumn("_b0", number(F.col("p"))).withColumn("_bin", F.explode(F.sequence("_b0", number(F.col("q")))))
    right = fences.withColumn("_f0", number(F.col("lo"))).withColumn("_bin", F.explode(F.sequence("_f0", number(F.col("hi")))))
    rows = left.join(right, "_bin").where((F.col("p") <= F.col("hi")) & (F.col("lo") <= F.col("q")) & (F.col("_bin") == F.greatest("_b0", "_f0")))
    return rows.drop("_bin", "_b0", "_f0")


def range_pairs(queries: DataFrame, keys: DataFrame) -> DataFrame:
    """queries(qid, p, q, ...) with each distinct k of keys(k) in the range.

    By ranks: as-of lookups give the ranks of a query's first and last key, and the run between them is joined by equality, so
    the work is that of the result whatever the distribution.
    """
    one = keys.select(F.lit("").alias("filter_id"), "k").distinct()
    largest = one.count() if leaf_bytes(one) >= SMALL else 0
    ranked = rank_keys(one, "window" if largest <= ROWS_A_RANGE else "bucketed", max(2, largest // ROWS_A_RANGE))
    table = ranked.select("filter_id", F.col("k").alias("_k"), "rk")
    rows = queries.where("p <= q").withColumn("filter_id", F.lit("")).withColumn("_p", F.when(F.col("p") > -(1 << 63), F.col("p") - 1))
    rows = asof(rows, table, "q", "_k", ["rk"]).drop("_k").withColumnRenamed("rk", "_last").where("_last is not null")
    rows = asof(rows, table, "_p", "_k", ["rk"]).drop("_k").withColumn("_first", F.coalesce(F.col("rk") + 1, F.lit(0))).drop("rk")
    rows = rows.where("_first <= _last").withColumn("rk", F.explode(F.sequence("_first", "_last")))
    return rows.join(ranked.select("rk", "k"), "rk").select(*queries.columns, "k")


def probe_all(f: GridFilter, queries: DataFrame, engine: str = "asof") -> DataFrame:
    """Every query against every filter whose fences it meets: qid, p, q, filter_id, maybe."""
    return probe(f, candidates(queries, f.meta.select("filter_id", "lo", "hi")).drop("lo", "hi"), engine)
