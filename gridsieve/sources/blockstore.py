"""A store of sorted block files in runs, each block guarded by its own filter.

Rows are dealt to runs by a hash of the key (levels of a log-structured store), sorted within a run and cut into blocks
of a fixed number of keys. The catalog has a row for each block: its fences and size. A range read
meets queries with fences, asks the filters of the blocks that remain, and reads only those that say maybe.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import cached_property, reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.asof import range_number, splitters
from ..functions.keyspace import mix, spark_text
from ..operators import bloom_ladder, probe, trie_range
from ..operators.exact import exact_truth
from ..operators.filter import GridFilter, PackedFilter, Settings, build_filter, pack_keys
from .tables import shared_path, stored

#: Bits per key of a ladder's levels where none are given: 14 together.
SPLIT = (11.2, 0.0, 0.0, 0.0, 2.8)
#: A trie's suffix bits where none are given.
TRIE_BITS = 4
RUN = mix("(k % 2147483647)", 91)
#: Blocks aimed at in a key range, the most ranges, queries of a range in a task, pairs of a query and a block answered at once.
BLOCKS_A_RANGE, MOST_RANGES, ROWS_A_TASK, AT_ONCE = 32, 256, 500_000, 1 << 17
#: Keys of the largest block whose filters are built where its queries are.
MOST_KEYS = 1 << 20
#: Keys that are numbered in one task.
KEYS_A_RANGE = 50_000


class Grids:
    """The grid filters of some rows' blocks, built when they are first asked for and then kept."""

    def __init__(self, data: DataFrame, settings: Settings):
        self.data, self.settings = data, settings

    @cached_property
    def filters(self) -> GridFilter:
        return build_filter(self.data.select("filter_id", "k").distinct(), **self.settings.__dict__).stored()


@dataclass(frozen=True)
class BlockStore:
    data: DataFrame  # filter_id, run, block_id, k, value columns
    grids: tuple[Grids, ...]  # one for each batch of runs
    keys_per_block: int
    runs: int

    @property
    def settings(self) -> Settings:
        return self.grids[0].settings

    @property
    def grid(self) -> GridFilter:
        parts = [g.filters for g in self.grids]
        return GridFilter(self.settings, *[reduce(DataFrame.unionByName, [getattr(p, c) for p in parts]) for c in ("pieces", "segments", "meta")])

    @property
    def catalog(self) -> DataFrame:
        return self.data.groupBy("run", "block_id", "filter_id").agg(F.min("k").alias("min_k"), F.max("k").alias("max_k"), F.count(F.lit(1)).alias("n"))


def blocks_of(rows: DataFrame, keys_per_block: int) -> DataFrame:
    """stored rows(run, k, ...) with block_id and filter_id: ranks within a run in two levels, so no run is one task."""
    columns, rows = ["run", "k", *[c for c in rows.columns if c not in ("run", "k")]], rows.where("k is not null")
    rows = rows.withColumn("_range", range_number(F.col("k"), splitters(rows, "k", KEYS_A_RANGE)))
    before = Window.partitionBy("run").orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    counts = rows.groupBy("run", "_range").agg(F.countDistinct("k").alias("_m")).select("run", "_range", F.coalesce(F.sum("_m").over(before), F.lit(0)).alias("_offset"))
    nth = F.dense_rank().over(Window.partitionBy("run", "_range").orderBy("k")) - 1  # equal keys stay together
    rows = rows.withColumn("_nth", nth).join(F.broadcast(counts), ["run", "_range"])  # one row a run and range
    rows = rows.select(*columns, F.floor((F.col("_offset") + F.col("_nth")) / keys_per_block).cast("long").alias("block_id"))
    return rows.withColumn("filter_id", F.concat_ws("-", F.col("run").cast("string"), F.col("block_id").cast("string")))


def load(rows: DataFrame, runs: int = 4, keys_per_block: int = 1000, grid: int = 256, first_run: int = 0, **settings) -> BlockStore:
    """rows(k, ...) into a new store; blocks are written as files of the shared folder, sorted by key."""
    rows = stored(rows.withColumn("run", (F.expr(spark_text(RUN)) % runs + first_run).cast("int")), "rows")
    path = shared_path(rows.sparkSession, "blocks")
    dealt = blocks_of(rows, keys_per_block)
    dealt.repartition("run", "block_id").sortWithinPartitions("run", "block_id", "k").write.partitionBy("run").parquet(path)
    data = rows.sparkSession.read.schema(dealt.schema).parquet(path)
    return BlockStore(data, (Grids(data, Settings(grid, **{"keys_per_piece": 100} | settings)),), keys_per_block, runs)


def fenced(store: BlockStore, queries: DataFrame) -> DataFrame:
    """queries(qid, width, p, q, ...) with filter_id for every block whose fences they meet."""
    fences = store.catalog.select("filter_id", F.col("min_k").alias("lo"), F.col("max_k").alias("hi"))
    return probe.candidates(queries, fences).drop("lo", "hi")


def answered(store: BlockStore, rows: DataFrame, kind: str, bits: int = TRIE_BITS, split: tuple[float, ...] = SPLIT) -> DataFrame:
    """rows of ``fenced`` with maybe, by the blocks' filters of one kind: grid, trie (suffix bits), ladder (bits per level) or fence."""
    keys = store.data.select("filter_id", "k").distinct()
    if kind == "fence":
        return rows.withColumn("maybe", F.lit(True))
    if kind == "trie":
        return trie_range.probe(trie_range.build(keys, "real", bits), rows, "real", bits)
    if kind == "ladder":
        return bloom_ladder.answer(keys, rows, list(split))
    if kind == "grid":
        return probe.probe(store.grid, rows, "arrow")
    raise ValueError(f"no filters of kind {kind!r}")


def guarded(store: BlockStore, queries: DataFrame, kind: str = "grid") -> DataFrame:
    """queries(qid, width, p, q) against blocks: qid, width, p, q, filter_id, maybe for every block inside the fences."""
    return answered(store, fenced(store, queries), kind)


def range_read(store: BlockStore, queries: DataFrame, kind: str = "grid", keep: tuple[str, ...] = ()) -> DataFrame:
    """The stored rows in each query's range, read from surviving blocks only: qid, the data's columns, and those of a block named in keep."""
    hit = guarded(store, queries, kind).where("maybe").select("qid", "p", "q", "filter_id")
    return hit.join(store.data, "filter_id").where((F.col("k") >= F.col("p")) & (F.col("k") <= F.col("q"))).drop("p", "q", *[c for c in ("filter_id", "run", "block_id") if c not in keep])


def io_count(store: BlockStore, queries: DataFrame, kind: str) -> DataFrame:
    """Per width: queries, blocks read, and blocks that hold a key of the range."""
    if kind not in ("none", "fence", "grid", "trie", "ladder"):
        raise ValueError(f"no filters of kind {kind!r}")
    if kind == "none":
        rows = queries.crossJoin(store.catalog.groupBy().agg(F.count(F.lit(1)).alias("blocks")))  # one row
        return rows.groupBy("width").agg(F.count(F.lit(1)).alias("queries"), F.sum("blocks").alias("reads")).select(F.lit(kind).alias("kind"), "width", "queries", "reads")
    reads = guarded(store, queries, kind).groupBy("width").agg(F.count_if("maybe").alias("reads"))
    total = queries.groupBy("width").agg(F.count(F.lit(1)).alias("queries"))
    return total.join(reads, "width", "left").select(F.lit(kind).alias("kind"), "width", "queries", F.coalesce("reads", F.lit(0)).alias("reads"))


def io_table(store: BlockStore, queries: DataFrame, kinds: tuple[str, ...], visible=None, io_us: float = 100.0, probe_us: float = 1.0, by: tuple[str, ...] = ()) -> DataFrame:
    """Per kind of filter, width and columns ``by``: queries, probes of filters, block reads, reads needed, the rate of empty blocks read, and cost.

    Fences are met, and the truth of every block taken, once for all kinds; each kind's filters are built once, so runs that share a store
    belong in one call, told apart by a column. visible(rows) may leave out blocks that a query can't see yet.
    """
    of = [*by, "width"]
    queries = stored(queries.select("qid", *of, "p", "q", *[c for c in queries.columns if c == "batch"]), "reads")
    if visible is None and store.settings.numeric == "exact" and store.keys_per_block <= MOST_KEYS:
        blocks = stored(store.data.groupBy("run", "filter_id").agg(F.array_sort(F.collect_set("k")).alias("ks")), "arrays")
        return table_of(*io_sums(blocks, store.settings, queries, [k for k in kinds if k != "none"], of), blocks.count(), kinds, by, io_us, probe_us)
    rows = fenced(store, queries)
    rows = rows.where(visible) if visible is not None else rows
    keys = store.data.select("filter_id", "k").distinct()
    # The as-of lookup of the truth answers for tries as well.
    rows = trie_range.probe_suffixes(stored(trie_range.depths(keys), "trie"), rows, [TRIE_BITS], truth=True) if "trie" in kinds else exact_truth(rows, keys)
    rows = rows.sortWithinPartitions("filter_id")  # a batch of rows then meets few filters
    rows = stored(rows, "fenced")
    total = queries.groupBy(*of).agg(F.count(F.lit(1)).alias("queries"))
    sums = []
    for kind in [k for k in kinds if k != "none"]:
        per = rows.withColumn("maybe", F.col("maybe_0")) if kind == "trie" else answered(store, rows, kind)
        per = per.groupBy(*of).agg(F.count(F.lit(1)).alias("probes"), F.count_if("maybe").alias("reads"), F.count_if("truth").alias("needed"), F.count_if(F.col("maybe") & ~F.col("truth")).alias("false"))
        sums.append(per.select(*of, F.lit(kind).alias("kind"), "probes", "reads", "needed", "false"))
    return table_of(total, reduce(DataFrame.union, sums) if sums else None, store.catalog.count(), kinds, by, io_us, probe_us)


def table_of(total: DataFrame, sums: DataFrame | None, blocks: int, kinds: tuple[str, ...], by: tuple[str, ...], io_us: float, probe_us: float) -> DataFrame:
    """The rows of ``io_table`` from queries, and sums(kind, probes, reads, needed, false), of every width and ``by``."""
    of = [*by, "width"]
    rows = total.withColumn("kind", F.explode(F.array(*[F.lit(k) for k in kinds])))
    rows = rows.join(sums, [*of, "kind"], "left") if sums is not None else rows.select("*", *[F.lit(None).cast("long").alias(c) for c in ("probes", "reads", "needed", "false")])
    reads = F.when(F.col("kind") == "none", F.col("queries") * blocks).otherwise(F.coalesce("reads", F.lit(0))).cast("long")
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    fpr = F.round(F.col("false") / F.nullif(F.col("probes") - F.col("needed"), F.lit(0)), 9).alias("fpr")
    rows = rows.select(*by, "kind", "width", "queries", zero("probes"), reads.alias("reads"), zero("needed"), fpr)
    return rows.withColumn("cost_ms", F.round(F.col("reads") * (io_us / 1000) + F.col("probes") * (probe_us / 1000), 6))


def io_sums(blocks: DataFrame, settings: Settings, queries: DataFrame, kinds: list[str], of: list[str]) -> tuple[DataFrame, DataFrame | None]:
    """Of stored blocks(run, filter_id, ks) and stored queries: queries for every ``of``, and probes, reads, needed and false reads by kind.

    Blocks and queries meet in key ranges, where the filters of a range's blocks are built and asked; only sums leave it. A pair is
    counted in the first range that both share. Ranges of many queries are dealt to several tasks.
    """
    fences = blocks.select("*", F.element_at("ks", 1).alias("lo"), F.element_at("ks", -1).alias("hi"))
    cuts = splitters(fences, "lo", max(BLOCKS_A_RANGE, fences.count() // MOST_RANGES))
    upto = lambda b: F.explode(F.sequence("_home", F.greatest("_home", range_number(F.col(b), cuts))))
    asked = queries.withColumn("_home", range_number(F.col("p"), cuts)).withColumn("_range", upto("q"))
    seen = stored(asked.groupBy(*of, "_range").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("_range") == F.col("_home")).alias("home")), "seen")
    total = seen.groupBy(*of).agg(F.sum("home").alias("queries"))
    if not kinds:
        return total, None
    parts = seen.groupBy("_range").agg((1 + F.floor(F.sum("n") / ROWS_A_TASK)).cast("int").alias("_parts"))
    tasks = parts.agg(F.sum("_parts")).first()[0] or 1
    parts = F.broadcast(parts)  # one row a range
    asked = asked.where("p <= q").join(parts, "_range").withColumn("_part", F.pmod(F.xxhash64("qid"), F.col("_parts")).cast("int"))
    held = fences.withColumn("_home", range_number(F.col("lo"), cuts)).withColumn("_range", upto("hi")).join(parts, "_range").withColumn("_part", F.explode(F.sequence(F.lit(0), F.col("_parts") - 1)))

    def sums(held: pa.Table, asked: pa.Table) -> pa.Table:
        keyed = [asked.column(c).combine_chunks().dictionary_encode(null_encoding="encode") for c in of]
        code = np.zeros(asked.num_rows, np.int64)
        for k in keyed:
            code = code * len(k.dictionary) + k.indices.to_numpy()
        _, first, code = np.unique(code, return_index=True, return_inverse=True)
        found = np.zeros((len(kinds), 4, len(first)), np.int64)
        if held.num_rows and asked.num_rows:
            here = asked.column("_range")[0].as_py()
            order = np.lexsort((held.column("lo").to_numpy(), held.column("run").to_numpy()))
            held = held.take(pa.array(order))
            guards = Guards([np.asarray(k.values) for k in held.column("ks")], settings, kinds)
            ends = [held.column(c).to_numpy() for c in ("run", "lo", "hi", "_home")]
            for row, block in met(*ends, *[asked.column(c).to_numpy() for c in ("p", "q", "_home")], here):
                p, q = asked.column("p").to_numpy()[row], asked.column("q").to_numpy()[row]
                truth, answers = guards.asked(block, p, q)
                for i, maybe in enumerate(answers):
                    for j, what in enumerate((np.ones(len(row), bool), maybe, truth, maybe & ~truth)):
                        found[i, j] += np.bincount(code[row[what]], minlength=len(first))
        kind, group = np.repeat(np.arange(len(kinds)), len(first)), np.tile(np.arange(len(first)), len(kinds))
        return pa.table([asked.column(c).take(pa.array(first[group])) for c in of] + [pa.array([kinds[k] for k in kind], pa.string())] + [pa.array(found[:, j].ravel()) for j in range(4)], names=[*of, "kind", "probes", "reads", "needed", "false"])

    deal = lambda rows: rows.repartition(min(2 * int(tasks), 4 * MOST_RANGES), "_range", "_part").groupBy("_range", "_part")
    asked = deal(asked.select("_range", "_part", "_home", *of, "p", "q"))
    schema = queries.select(*of, F.lit("").alias("kind"), *[F.lit(0).cast("long").alias(c) for c in ("probes", "reads", "needed", "false")]).schema
    rows = deal(held.select("_range", "_part", "_home", "run", "lo", "hi", "ks")).cogroup(asked).applyInArrow(sums, schema)
    return total, rows.groupBy(*of, "kind").agg(*[F.sum(c).alias(c) for c in ("probes", "reads", "needed", "false")])


def met(run, lo, hi, home, p, q, asker, here: int):
    """Rows of queries and numbers of blocks (in order of run and lo) whose ends they meet in this range, by block, some at a time."""
    first, last = [], []
    bounds = np.flatnonzero(np.append(True, run[1:] != run[:-1]))
    for a, b in zip(bounds, np.append(bounds[1:], len(run))):  # blocks of a run don't overlap
        first.append(a + np.searchsorted(hi[a:b], p, "left"))
        last.append(a + np.searchsorted(lo[a:b], q, "right"))
    first, last = np.stack(first, 1).ravel(), np.stack(last, 1).ravel()
    n = np.maximum(0, last - first)
    upto = np.cumsum(n)
    for s in range(0, int(upto[-1]), AT_ONCE):
        nth = np.arange(s, min(s + AT_ONCE, int(upto[-1])))
        at = np.searchsorted(upto, nth, side="right")
        row, block = at // len(bounds), last[at] - (upto[at] - nth)
        keep = np.maximum(home[block], asker[row]) == here
        row, block = row[keep], block[keep]
        order = np.argsort(block, kind="stable")
        yield row[order], block[order]


class Guards:
    """The filters of some blocks, by their ascending keys."""

    def __init__(self, keys: list[np.ndarray], settings: Settings, kinds: list[str], bits: int = TRIE_BITS, split: tuple[float, ...] = SPLIT):
        self.keys, self.kinds = keys, kinds
        self.grids = PackedFilter.several([pack_keys(settings, k) for k in keys]) if "grid" in kinds else []
        self.tries = [trie_range.intervals(k, bits) for k in keys] if "trie" in kinds else []
        self.ladder = bloom_ladder.PackedLadder.of(keys, list(split)) if "ladder" in kinds else None

    def asked(self, block: np.ndarray, p: np.ndarray, q: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        """Whether a key lies in [p, q], p <= q, of each row's block (in ascending order), and what the filters of every kind say."""
        truth, maybe = np.zeros(len(p), bool), {k: np.ones(len(p), bool) for k in self.kinds}
        names, start = np.unique(block, return_index=True)
        for b, s, e in zip(names, start, np.append(start[1:], len(block))):
            x, y = p[s:e], q[s:e]
            truth[s:e] = holds(self.keys[b], self.keys[b], x, y)
            if "grid" in maybe:
                maybe["grid"][s:e] = self.grids[b].might_contain(x, y)
            if "trie" in maybe:
                maybe["trie"][s:e] = holds(*self.tries[b], x, y)
        if "ladder" in maybe:
            maybe["ladder"] = self.ladder.maybe(block, p, q)
        return truth, [maybe[k] for k in self.kinds]


def holds(lo: np.ndarray, hi: np.ndarray, p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Whether [p, q] meets one of the ascending, disjoint intervals."""
    at = np.searchsorted(lo, q, side="right") - 1
    return (at >= 0) & (hi[np.maximum(at, 0)] >= p)


def cost_model(io: DataFrame, io_us: float = 100.0, probe_us: float = 1.0, open_us: float = 20.0) -> DataFrame:
    """io(reads, probes, ...) with time for block reads, filter probes and opening what was read, and the reads' share."""
    for name, column, us in (("io_ms", "reads", io_us), ("probe_ms", "probes", probe_us), ("open_ms", "reads", open_us)):
        io = io.withColumn(name, F.round(F.col(column) * (us / 1000), 6))
    return io.withColumn("io_share", F.round(F.col("io_ms") / (F.col("io_ms") + F.col("probe_ms") + F.col("open_ms")), 6))


def write_batch(store: BlockStore, rows: DataFrame) -> BlockStore:
    """A flush: new rows become a run of their own with new filters; older runs stay as they are."""
    last = store.data.agg(F.max("run")).first()[0]
    first = store.runs if last is None else max(store.runs, last + 1)
    new = load(rows, 1, store.keys_per_block, store.settings.grid, first, keys_per_piece=store.settings.keys_per_piece)
    return replace(store, data=store.data.unionByName(new.data), grids=store.grids + new.grids)


def compact(store: BlockStore, newest: str = "seq") -> BlockStore:
    """All runs merged into one level: of rows with one key the newest stays, filters are built anew."""
    data = store.data
    if newest in data.columns:
        data = data.withColumn("_nth", F.row_number().over(Window.partitionBy("k").orderBy(F.desc(newest)))).where("_nth = 1").drop("_nth")
    return load(data.drop("run", "block_id", "filter_id"), store.runs, store.keys_per_block, store.settings.grid, keys_per_piece=store.settings.keys_per_piece)
