"""Best-fit packing of documents into sequences of at most so many tokens.

Only the numbers of pieces of each length matter for the plan, at most ``CAPACITY`` of them. On that
histogram the dominance reduction fixes sets for good: a piece alone when nothing fits beside
it, and with its best partner when that partner fills the sequence, when no two others fit
together, or when at most two others fit and no two of them sum to more than the partner. What is left is packed by best fit,
longest first, whole classes of equal sequences at a time. The plan tells, for each length, which ranks go to which
sequences; ranks come from counts by slice of a digest, so no length is gathered in one task.

Cases: null text is empty and is one piece (the end mark alone); only documents above the capacity are
cut; repeated rows are packed each; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import bisect
import functools
import unicodedata
import zlib
from dataclasses import dataclass, field

import numpy as np
from gridsieve import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .bpe import Encoder, in_batches, separate_tokens
from .common import stored, table, text_of

VOCABULARY, END_ID, CAPACITY = "word_bpe_49k.json", 1, 4096
# Fixed value: the pre-token pattern of the vocabulary file.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\p{White_Space}\p{L}\p{N}]+"
#: Ranks aimed at in a slice of a length, and the most slices.
SLICE, MOST_SLICES = 250, 1 << 16


def lowered(text: str) -> str:
    """Canonical composition, then lower case of each character by itself."""
    if not text.isascii():
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
    return text.lower()


@functools.cache
def encoder(path: str) -> Encoder:
    return Encoder(path, separate_tokens, PATTERN, lowered, keep_ids=True)


def pieces(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 (and ids): the documents' ids with the end mark, cut only above the capacity."""
    path = path or _tokenizer_assets.path(VOCABULARY)

    def cut(batches):
        e = encoder(path)
        for batch in batches:
            texts, own = batch.column("text").to_pylist(), batch.column("doc_id")
            for a, b in in_batches(texts):
                row, piece, start, length, crc, kept = [], [], [], [], [], []
                for i, ids in enumerate(e.encode(texts[a:b])):
                    ids = np.append(ids, np.uint32(END_ID)).astype("<u4")
                    for k, s in enumerate(range(0, len(ids), capacity)):
                        x = ids[s : s + capacity]
                        row.append(a + i), piece.append(k), start.append(s), length.append(len(x)), crc.append(zlib.crc32(x.tobytes()))
                        if with_ids:
                            kept.append(x)
                out = [own.take(pa.array(row, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
                yield pa.RecordBatch.from_arrays([*out, *([pa.array(kept, pa.list_(pa.int64()))] if with_ids else [])], names=["doc_id", "piece", "start", "length", "ids_crc32", *["ids"] * with_ids])

    rows = docs.select("doc_id", text_of().alias("text"))
    return rows.mapInArrow(cut, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, piece int, start long, length long, ids_crc32 long" + ", ids array<long>" * with_ids)


@dataclass
class Bins:
    """So many equal sequences and what each holds: (length, how many), in order of place."""

    count: int
    left: int
    items: tuple = ()

    def take(self, count: int, length: int, each: int) -> Bins:
        self.count -= count
        return Bins(count, self.left - each * length, (*self.items, (length, each)))


def reduce_by_dominance(counts: dict[int, int], capacity: int) -> tuple[list[Bins], dict[int, int]]:
    """Sets fixed for good, and the counts that stay."""
    counts = {k: v for k, v in counts.items() if v}
    fixed = []
    sizes = sorted(counts)

    def smallest(n: int) -> list[int]:
        out: list[int] = []
        for s in sizes:
            out += [s] * min(n - len(out), counts[s])
            if len(out) == n:
                break
        return out

    def spend(length: int, n: int) -> None:
        counts[length] -= n
        if not counts[length]:
            del counts[length]
            sizes.pop(bisect.bisect_left(sizes, length))

    def best_pair(room: int) -> int:
        """The largest sum of two pieces that is at most room."""
        i, j, best = 0, bisect.bisect_right(sizes, room) - 1, 0
        while i <= j:
            if i == j and counts[sizes[i]] < 2:
                break
            total = sizes[i] + sizes[j]
            if total <= room:
                best, i = max(best, total), i + 1
            else:
                j -= 1
        return best

    for long in sorted(counts, reverse=True):
        while n := counts.get(long, 0):
            spend(long, 1)  # the piece itself isn't among its partners; longer ones that stayed are
            room, few = capacity - long, smallest(3)
            at = bisect.bisect_right(sizes, room)
            partner = sizes[at - 1] if at else 0
            sure = partner and (
                partner == room
                or len(few) < 2
                or few[0] + few[1] > room
                or (len(few) < 3 or sum(few) > room) and best_pair(room) <= partner
            )
            if n == 1:
                bisect.insort(sizes, long)
            counts[long] = n
            if not partner:
                fixed.append(Bins(n, room, ((long, 1),)))
                spend(long, n)
            elif not sure:
                break
            elif partner == long:
                fixed.append(Bins(n // 2, room - long, ((long, 2),)))
                spend(long, n // 2 * 2)
            else:
                m = min(n, counts[partner])
                fixed.append(Bins(m, room - partner, ((long, 1), (partner, 1))))
                spend(long, m)
                spend(partner, m)
    return fixed, counts


def best_fit(counts: dict[int, int], capacity: int) -> list[Bins]:
    """Best fit, longest first, on classes of equal sequences: a class that is tightest takes as many of a length as fit."""
    by_left: dict[int, list[Bins]] = {}
    lefts: list[int] = []

    def put(b: Bins) -> None:
        if b.left not in by_left:
            by_left[b.left] = []
            bisect.insort(lefts, b.left)
        by_left[b.left].append(b)

    for length in sorted(counts, reverse=True):
        n = counts[length]
        while n:
            at = bisect.bisect_left(lefts, length)
            if at < len(lefts):
                left = lefts[at]
                group = by_left[left]
                have = group[-1]
            else:
                left, group, have = capacity, None, Bins(n, capacity)
            each = left // length
            many, each = (min(have.count, n // each), each) if n >= each else (1, n)
            n -= many * each
            new = have.take(many, length, each)
            if group is not None and not have.count:
                group.pop()
                if not group:
                    del by_left[left]
                    lefts.pop(at)
            put(new)
    return [b for group in by_left.values() for b in group]


@dataclass
class Plan:
    """For each length intervals of ranks: from, sequences from, pieces a sequence, offset in it."""

    sequences: int = 0
    rows: list = field(default_factory=list)

    def arrays(self) -> dict[str, np.ndarray]:
        rows = sorted(self.rows)
        return {k: np.array([r[i] for r in rows], np.int64) for i, k in enumerate(("length", "rank", "sequence", "each", "offset"))}


def plan_sequences(counts: dict[int, int], capacity: int = CAPACITY) -> Plan:
    """The whole packing of a histogram of lengths."""
    fixed, kept = reduce_by_dominance(dict(counts), capacity)
    plan, used = Plan(), dict.fromkeys(counts, 0)
    for b in [*fixed, *best_fit(kept, capacity)]:
        if not b.count:
            continue
        offset = 0
        for length, each in b.items:
            plan.rows.append((length, used[length], plan.sequences, each, offset))
            used[length] += b.count * each
            offset += length * each
        plan.sequences += b.count
    assert used == dict(counts)
    return plan


def packed(rows: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Pieces (doc_id, piece, length, ...) with sequence_id and offset. At most ``capacity`` counts come to the driver."""
    per = rows.groupBy("length").agg(F.count(F.lit(1)).alias("_n"))
    counts = {r["length"]: r["_n"] for r in per.collect()}
    plan = plan_sequences(counts, capacity).arrays()
    key = F.xxhash64("doc_id", "piece", "start", "ids_crc32")
    slices = F.create_map(*[F.lit(x).cast("long") for k, v in counts.items() if v > SLICE for x in (k, min(v // SLICE, MOST_SLICES))])[F.col("length")] if any(v > SLICE for v in counts.values()) else F.lit(None)
    rows = rows.withColumn("_key", key).withColumn("_slice", F.pmod("_key", F.coalesce(slices, F.lit(1))))
    sizes = rows.groupBy("length", "_slice").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy("length").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    bases = sizes.select("length", "_slice", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    within = Window.partitionBy("length", "_slice").orderBy("_key", "doc_id", "piece")
    ranked = rows.withColumn("_nth", F.row_number().over(within) - 1).join(bases, ["length", "_slice"])
    ranked = ranked.withColumn("_rank", F.col("_base") + F.col("_nth")).drop("_key", "_slice", "_nth", "_base")
    names = [c for c in rows.columns if not c.startswith("_")]
    schema = ", ".join(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in names) + ", sequence_id long, offset long"

    def place(batches):
        span = int(plan["rank"].max()) + 1 if len(plan["rank"]) else 1
        order = plan["length"] * span + plan["rank"]
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("_rank").to_numpy()
            at = np.searchsorted(order, length * span + np.minimum(rank, span - 1), side="right") - 1
            nth = rank - plan["rank"][at]
            each = plan["each"][at]
            out = [pa.array(plan["sequence"][at] + nth // each), pa.array(plan["offset"][at] + nth % each * length)]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], *out], names=[*names, "sequence_id", "offset"])

    return ranked.select(*names, "_rank").mapInArrow(place, schema)


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))


def pack_documents(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    return packed(stored(pieces(docs, path, capacity), "pieces"), capacity).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
