"""Rates of filters of one large key set in one pass: keys in slices of ranks, each of which meets the queries that begin in it.

Knots and segments lie at fixed ranks, so a slice that begins at a multiple of both holds whole pieces and whole segments: a task builds them from the
slice's keys (model, code), decodes them and answers its queries by arrays. A range that begins in a slice and goes beyond it holds the next slice's
first key, so no other slice is asked. Tasks give sums only. A slice of many queries is dealt to several tasks, each of which builds it anew.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import codec as codecs
from ..functions.asof import MOST_RANGES, ROWS_A_RANGE
from ..functions.keyspace import mixed
from ..sources.tables import stored
from . import bloom_point, trie_range
from .filter import Settings

#: Keys of a slice, and left ends of queries of a task; bytes of a piece of a Bloom filter while its parts meet.
KEYS_A_SLICE, ENDS_A_TASK, BLOOM_PIECE = 100_000, 250_000, 1 << 19
KEYS, OTHERS = 1, 2
MOST, LEAST = np.iinfo(np.int64).max, np.iinfo(np.int64).min
SUMS = "arm int, work int, kind int, queries long, empty long, false_positives long, false_negatives long, bits long, parts long"


@dataclass(frozen=True)
class Runs:
    """Distinct keys in ascending runs: stored rows (run, side, n, keys), and what the driver knows of each: ranks at which runs of keys and of others begin."""

    table: DataFrame
    starts: dict[int, np.ndarray]  # by side
    n: int
    low: int
    high: int

    def rows(self, side: int, name: str) -> DataFrame:
        """filter_id, k, rk, n of the keys of a side."""
        starts, n = self.starts[side], int(self.starts[side][-1])

        def unpacked(batches):
            for b in batches:
                for run, data in zip(b.column("run").to_pylist(), b.column("keys").to_pylist(), strict=True):
                    k = np.frombuffer(data, "<i8")
                    for at in range(0, len(k), 50_000):
                        part = k[at : at + 50_000]
                        yield pa.RecordBatch.from_arrays([pa.array(part), pa.array(starts[run] + at + np.arange(len(part)))], names=["k", "rk"])

        rows = self.table.where(F.col("side") == side).select("run", "keys").mapInArrow(unpacked, "k long, rk long")
        return rows.select(F.lit(name).alias("filter_id"), "k", "rk", F.lit(n).cast("long").alias("n"))


def sorted_runs(rows: DataFrame, count: int, side) -> Runs:
    """Runs of rows(k), repeated or not, about count; side, of an array of keys, gives sums of KEYS and OTHERS. Repeats go within batches first, so that a frequent key fills no task."""
    ranges = max(1, min(MOST_RANGES, count // ROWS_A_RANGE))
    cuts = np.array([], np.int64)
    if ranges > 1:
        shares = [i / ranges for i in range(1, ranges)]
        cuts = np.unique(np.array(rows.agg(F.percentile_approx("k", shares, max(10_000, 20 * ranges)).alias("s")).first()["s"] or [], np.int64))

    def dealt(batches):
        for b in batches:
            k = np.unique(b.column("k").to_numpy())
            k, of = k[(sides := side(k)) > 0], sides[sides > 0]
            yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(cuts, k, side="right").astype(np.int32)), pa.array(k), pa.array(of.astype(np.int32))], names=["run", "k", "side"])

    def one(t: pa.Table) -> pa.Table:
        k, at = np.unique(t.column("k").to_numpy(), return_index=True)
        side, run = t.column("side").to_numpy()[at], t.column("run")[0].as_py()
        found = [(s, k[(side & s) > 0]) for s in (KEYS, OTHERS)]
        found = [(s, x) for s, x in found if len(x)]
        return pa.table({"run": pa.array([run] * len(found), pa.int32()), "side": pa.array([s for s, _ in found], pa.int32()), "n": pa.array([len(x) for _, x in found], pa.int64()), "low": pa.array([int(x[0]) for _, x in found], pa.int64()), "high": pa.array([int(x[-1]) for _, x in found], pa.int64()), "keys": pa.array([x.astype("<i8").tobytes() for _, x in found], pa.binary())})

    table = rows.mapInArrow(dealt, "run int, k long, side int").repartition(len(cuts) + 1, "run")
    table = stored(table.groupBy("run").applyInArrow(one, "run int, side int, n long, low long, high long, keys binary"), "runs")
    known = table.select("run", "side", "n", "low", "high").collect()  # a row for each run
    starts = {}
    for s in (KEYS, OTHERS):
        size = np.zeros(len(cuts) + 1, np.int64)
        for r in known:
            if r["side"] == s:
                size[r["run"]] = r["n"]
        starts[s] = np.append(0, np.cumsum(size))
    of = [r for r in known if r["side"] == KEYS]
    return Runs(table, starts, int(starts[KEYS][-1]), min((r["low"] for r in of), default=0), max((r["high"] for r in of), default=0))


@dataclass(frozen=True)
class Slices:
    """Where slices of a key set begin: firsts, seconds and lasts are keys."""

    size: int
    n: int
    firsts: np.ndarray
    seconds: np.ndarray
    lasts: np.ndarray

    def of_rank(self, rank: np.ndarray) -> np.ndarray:
        return np.minimum(rank // self.size, len(self.firsts) - 1)

    def of(self, x: np.ndarray) -> np.ndarray:
        """The slice in which a range begins."""
        return np.searchsorted(self.firsts[1:], x, side="right")


def unit(grids: list[Settings]) -> int:
    """Ranks at whose multiples all grids have knots and bounds of segments."""
    return math.lcm(*[x for g in grids for x in (g.keys_per_piece, g.beta)])


def slices_of(runs: Runs, step: int) -> Slices:
    size = step * max(1, KEYS_A_SLICE // step)
    n, count, starts = runs.n, max(1, -(-(runs.n - 1) // size)), runs.starts[KEYS]

    def edges(batches):
        for b in batches:
            for run, data in zip(b.column("run").to_pylist(), b.column("keys").to_pylist(), strict=True):
                k = np.frombuffer(data, "<i8")
                rank = np.append((np.arange(count)[:, None] * size + np.array([-1, 0, 1])).ravel(), n - 1)
                rank = np.unique(rank[(rank >= starts[run]) & (rank < starts[run] + len(k))])
                yield pa.RecordBatch.from_arrays([pa.array(rank), pa.array(k[rank - starts[run]])], names=["rank", "k"])

    at = {r["rank"]: r["k"] for r in runs.table.where(F.col("side") == KEYS).select("run", "keys").mapInArrow(edges, "rank long, k long").collect()}  # three rows a slice
    pick = lambda ranks: np.array([at[min(r, n - 1)] for r in ranks], np.int64)
    begin = [i * size for i in range(count)]
    return Slices(size, n, pick(begin), pick([b + 1 for b in begin]), pick([b - 1 for b in begin[1:]] + [n - 1]))


class Grid:
    """A slice's part of a grid filter: knots, code, and its ones as they are decoded."""

    def __init__(self, k: np.ndarray, begin: int, after: int | None, n: int, grid: int, s: int, beta: int, codec: str, edge: str):
        """k: ascending keys from rank begin on; after: the next slice's first key."""
        m, self.grid, self.edge, self.begin, self.n, self.last = len(k), grid, edge, begin, n, after is None
        if self.last:
            c = np.append(np.arange(0, max(m - 1, 1), s), m - 1)
            self.x, self.c = k[c], c + begin
        else:
            self.x, self.c = np.append(k[::s], after), np.append(np.arange(0, m, s), m) + begin
        pos = np.unique(codecs.exact_cells(k, *self.piece(np.minimum(np.arange(m) // s, len(self.c) - 2)), grid))
        seg = pos // (grid * beta)
        names, sizes = np.unique(seg, return_counts=True)
        payloads, nbits = codecs.encode(codec, pos - seg * (grid * beta), sizes, grid, beta)
        self.bits, self.segments = int(nbits.sum()), len(names)
        ones = np.repeat(names, sizes) * (grid * beta) + codecs.decode(codec, payloads, sizes, grid, beta)
        self.ones = np.append(ones, MOST if self.last else (begin + m) * grid)  # and the next slice's first

    def piece(self, j: np.ndarray) -> tuple:
        return self.x[j], self.x[j + 1], self.c[j], self.c[j + 1]

    def located(self, x: np.ndarray) -> tuple:
        """What cells of x follow from, for all grids with like knots."""
        j = np.clip(np.searchsorted(self.x, x, side="right") - 1, 0, len(self.x) - 2)
        return np.clip(x, self.x[0], self.x[-1]), self.piece(j), x < self.x[0], x > self.x[-1]

    def cells(self, at: tuple) -> np.ndarray:
        inside, piece, left, right = at
        pos = codecs.exact_cells(inside, *piece, self.grid)
        clamp = self.edge == "clamp"
        if self.begin == 0:
            pos[left] = 0 if clamp else -1
        if self.last:
            pos[right] = self.n * self.grid - (1 if clamp else 0)
        return pos

    def next_one(self, a: np.ndarray) -> np.ndarray:
        return self.ones[np.searchsorted(self.ones, a)]


def bloom_bits(runs: Runs, sizes: list[tuple[int, int]]) -> list[bytes]:
    """Set bits of Bloom filters given as (bits, hashes), as byte strings: tasks set those of their runs, and pieces of a filter meet."""

    def parts(batches):
        bits, any_keys = [np.zeros(-(-m // 8), np.uint8) for m, _ in sizes], False
        for b in batches:
            for data in b.column("keys").to_pylist():
                any_keys, (low, high) = True, bloom_point.parted(np.frombuffer(data, "<i8"))
                for i in range(max(h for _, h in sizes)):
                    total = mixed(low, 100 + 2 * i) + mixed(high, 101 + 2 * i)
                    for (m, h), of in zip(sizes, bits):
                        if i < h:
                            at = total % m
                            np.bitwise_or.at(of, at >> 3, np.left_shift(1, at & 7).astype(np.uint8))
        for arm, of in enumerate(bits if any_keys else []):
            for piece, at in enumerate(range(0, len(of), BLOOM_PIECE)):
                yield pa.RecordBatch.from_arrays([pa.array([arm], pa.int32()), pa.array([piece], pa.int32()), pa.array([of[at : at + BLOOM_PIECE].tobytes()], pa.binary())], names=["arm", "piece", "data"])

    def met(t: pa.Table) -> pa.Table:
        out = np.bitwise_or.reduce([np.frombuffer(x, np.uint8) for x in t.column("data").to_pylist()])
        return pa.table({"arm": t.column("arm").slice(0, 1), "piece": t.column("piece").slice(0, 1), "data": pa.array([out.tobytes()], pa.binary())})

    keys = runs.table.where(F.col("side") == KEYS).select("keys")
    rows = keys.coalesce(keys.sparkSession.sparkContext.defaultParallelism).mapInArrow(parts, "arm int, piece int, data binary")
    rows = stored(rows.groupBy("arm", "piece").applyInArrow(met, "arm int, piece int, data binary"), "bloom")
    return [b"".join(bytes(r["data"]) for r in rows.where(F.col("arm") == i).orderBy("piece").toLocalIterator()) for i in range(len(sizes))]


def bloom_answers(x: np.ndarray, sizes: list[tuple[int, int]], bits: list[np.ndarray]) -> list[np.ndarray]:
    """Whether all positions of x are set, for each filter; only points that some filter still holds are hashed on."""
    out, live = [np.ones(len(x), bool) for _ in sizes], np.arange(len(x))
    low, high = bloom_point.parted(x)
    for i in range(max(h for _, h in sizes)):
        if not len(live):
            break
        total = mixed(low[live], 100 + 2 * i) + mixed(high[live], 101 + 2 * i)
        more = np.zeros(len(live), bool)
        for (m, h), of, hit in zip(sizes, bits, out):
            if i < h:
                at = np.fmod(total, m)  # below 0 only for numbers below 0, which no filter here holds
                hit[live] &= (at >= 0) & ((of[at >> 3] >> (at & 7) & 1) > 0)
            if i + 1 < h:
                more |= hit[live]
        live = live[more]
    return out


def sums(spark: SparkSession, runs: Runs, ends: DataFrame, widths: list[list[int]], grids: list[Settings], tries: list[int], blooms: list[tuple[int, int]], mix: int | None) -> DataFrame:
    """SUMS of filters in the order grids, tries, blooms over ends(work, id, p), each with all widths of its work.

    Grids are Settings; tries are suffix bits. kind numbers the widths; with mix (a salt) one query in four counts under the kind
    behind them, too. Rows with work -1 give sizes: bits of code and segments of a grid, edges of a trie.
    """
    slices, works = slices_of(runs, unit(grids)), len(widths)
    shared = spark.sparkContext.broadcast(bloom_bits(runs, blooms)) if blooms else None
    count = len(slices.firsts)

    def counted(batches):
        total = np.zeros(count, np.int64)
        for b in batches:
            total += np.bincount(slices.of(b.column("p").to_numpy()), minlength=count)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], names=["slice", "n"])

    asked = np.zeros(count, np.int64)
    for r in ends.select("p").mapInArrow(counted, "slice int, n long").groupBy("slice").agg(F.sum("n").alias("n")).collect():  # a row a slice
        asked[r["slice"]] = r["n"]
    copies = np.maximum(1, -(-asked // ENDS_A_TASK))
    base = np.cumsum(copies) - copies
    tasks, starts = int(copies.sum()), runs.starts[KEYS]

    def cut(batches):
        """Runs to parts of slices, repeated for all tasks of a slice."""
        for b in batches:
            for run, data in zip(b.column("run").to_pylist(), b.column("keys").to_pylist(), strict=True):
                k = np.frombuffer(data, "<i8")
                of = slices.of_rank(starts[run] + np.arange(len(k)))
                for at in np.flatnonzero(np.append(True, of[1:] != of[:-1])).tolist():
                    i, end = int(of[at]), int(np.searchsorted(of, of[at], side="right"))
                    part = k[at:end].tobytes()
                    for c in range(int(copies[i])):
                        yield pa.RecordBatch.from_arrays([pa.array([int(base[i]) + c], pa.int32()), pa.array([i], pa.int32()), pa.array([c], pa.int32()), pa.array([int(starts[run]) + at], pa.int64()), pa.array([part], pa.binary())], names=["task", "slice", "copy", "rank", "keys"])

    def routed(batches):
        for b in batches:
            w, i, p = (b.column(c).to_numpy() for c in ("work", "id", "p"))
            of = slices.of(p)
            flags = np.zeros(len(p), np.int64)
            if mix is not None:
                for j, many in enumerate(widths):
                    at = np.flatnonzero(w == j)
                    for v in range(len(many)):
                        flags[at] |= (mixed((i[at] * len(many) + v) * works + j, mix) % 4 == 0).astype(np.int64) << v
            task = base[of] + np.mod(mixed(i, 3), copies[of])
            yield pa.RecordBatch.from_arrays([pa.array(task.astype(np.int32)), pa.array(w), pa.array(flags), pa.array(p)], names=["task", "work", "flags", "p"])

    def answered(held: pa.Table, asked: pa.Table) -> pa.Table:
        i, copy = held.column("slice")[0].as_py(), held.column("copy")[0].as_py()
        order = np.argsort(held.column("rank").to_numpy())
        k = np.concatenate([np.frombuffer(held.column("keys")[int(j)].as_py(), "<i8") for j in order])
        begin, out = i * slices.size, []
        after = int(slices.firsts[i + 1]) if i + 1 < count else None
        built = [Grid(k, begin, after, slices.n, g.grid, g.keys_per_piece, g.beta, g.codec, g.edge) for g in grids]
        near = np.concatenate((slices.lasts[i - 1 : i] if i else k[:0], k, k[:0] if after is None else np.array([after, slices.seconds[i + 1]])))
        near = near[:-1] if after is not None and near[-1] == near[-2] else near
        same = trie_range.shared(near)
        here = slice(bool(i), bool(i) + len(k))
        if not copy:
            out += [(a, -1, 0, 0, 0, 0, 0, g.bits, g.segments) for a, g in enumerate(built)]
            edges = int((1 + np.maximum(same[:-1], same[1:]) - same[:-1])[here].sum())
            out += [(len(grids) + a, -1, 0, 0, 0, 0, 0, edges, 0) for a in range(len(tries))]
        # Of the last key up to q and the one after it.
        spans = []
        for bits in tries:
            low, high = trie_range.intervals(near, bits, same)
            spans.append((np.append(low[here], MOST if after is None else low[here.stop]), np.append(LEAST, high[here])))
        keys_on = np.append(k, MOST if after is None else after)
        w, flags, ps = (asked.column(c).to_numpy() for c in ("work", "flags", "p"))
        order = np.argsort(ps, kind="stable")
        w, flags, ps = w[order], flags[order], ps[order]
        for j, many in enumerate(widths):
            of = w == j
            p, flag = ps[of], flags[of]
            if not len(p):
                continue
            at = {g.keys_per_piece: x.located(p) for g, x in zip(grids, built)}
            a = [x.cells(at[g.keys_per_piece]) for g, x in zip(grids, built)]
            ones, found = [x.next_one(y) for x, y in zip(built, a)], keys_on[np.searchsorted(k, p)]
            points = bloom_answers(p, blooms, [np.frombuffer(x, np.uint8) for x in shared.value]) if blooms else []
            total = np.zeros((len(grids) + len(tries) + len(blooms), 2, len(many) + 1), np.int64)
            seen = np.zeros((2, len(many) + 1), np.int64)
            for v, width in enumerate(many):
                q = p + width
                truth, part = (found <= q) & (found < MOST), (flag >> v & 1) > 0
                at = {g.keys_per_piece: x.located(q) for g, x in zip(grids, built)} if width else at
                maybe = [one <= (x.cells(at[g.keys_per_piece]) if width else y) for g, x, y, one in zip(grids, built, a, ones)]
                if tries:
                    to = np.searchsorted(k, q, side="right")
                    maybe += [(high[to] >= p) | (low[to] <= q) for low, high in spans]
                seen[:, v] = len(p), np.count_nonzero(~truth)
                seen[:, -1] += np.count_nonzero(part), np.count_nonzero(part & ~truth)
                for arm, m in enumerate([*maybe, *points]):
                    wrong = np.flatnonzero(m != truth)
                    for s, x in enumerate((wrong[m[wrong]], wrong[~m[wrong]])):
                        total[arm, s, v] += len(x)
                        total[arm, s, -1] += np.count_nonzero(part[x])
            for arm in range(len(total)):
                out += [(arm, j, v, int(seen[0, v]), int(seen[1, v]), int(total[arm, 0, v]), int(total[arm, 1, v]), 0, 0) for v in range(len(many) + (mix is not None)) if seen[0, v]]
        kinds = [pa.int32()] * 3 + [pa.int64()] * 6
        columns = list(zip(*out)) or [[]] * len(kinds)
        return pa.table([pa.array(c, t) for c, t in zip(columns, kinds)], names=[c.split()[0] for c in SUMS.split(", ")])

    held = runs.table.where(F.col("side") == KEYS).select("run", "keys").mapInArrow(cut, "task int, slice int, copy int, rank long, keys binary")
    rows = ends.select("work", "id", "p").mapInArrow(routed, "task int, work int, flags long, p long")
    both = held.repartition(tasks, "task").groupBy("task").cogroup(rows.repartition(tasks, "task").groupBy("task")).applyInArrow(answered, SUMS)
    names = [c.split()[0] for c in SUMS.split(", ")]
    return stored(both.groupBy(*names[:3]).agg(*[F.sum(c).alias(c) for c in names[3:]]), "sums")
