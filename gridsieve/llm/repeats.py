"""Removal of repeated byte strings by a depth-limited radix order of suffixes.

Only suffixes at anchors are ordered: the anchor of a window of WINDOW bytes is the place in it
whose GRAM-byte digit has the least hash (leftmost on ties), so equal windows have equal anchors at equal places, and
neighbouring windows share one. Digits are taken from the most significant one on, each longer than the one before, and
what is alone under a digit is left out of the next pass:

1. the gram of GRAM bytes, and the whole block of bytes that the windows of an anchor span. Equal blocks: all but
   the first are covered whole (map tasks drop theirs before the shuffle). A gram with one block needs no more.
2. the core, where a gram has more than BLOCKS blocks: windows are classed by the anchor's place in them, and equal ones of a class share
   all but CLASS - 1 of their bytes, whatever surrounds them. A block has at most five cores; a core that occurs once has no repeated window.
3. the window: the blocks of a gram, or the stretches of a core, are ordered by all WINDOW bytes. Equal groups are the repeated windows.

A pass moves a row for each block or core, not for each window. Only where more than BLOCKS stretches share a core are windows
moved, each once from a share of SHARE stretches. Grams and blocks are told apart by 64 hash bits each, cores and those windows by 128,
other windows by their bytes. A digit that many rows share is no task of its own: grams that are frequent in a sample of texts are
dealt by block, cores and windows are counted with partial sums and the frequent ones met by broadcast.

A window is covered when an equal one starts earlier: smaller doc_id, or the same document and an earlier start.

Cases: null text is empty; texts shorter than a window lose nothing; rows that repeat both doc_id and text are one
document, treated alike; different texts under one doc_id are documents in order of a digest (of TAG bits: more than a few
hundred texts of one id may be taken for each other); null doc_ids stand for a digest of their texts, below -2^62, and so come first; an empty
table gives no rows; further columns of the input are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import may_match, meeting, partitions, stored, table, text_of
from .shingles import POWERS, mix

WINDOW, GRAM, CLASS = 100, 20, 17
#: Blocks of a gram, or stretches of a core, whose windows one task orders.
BLOCKS = 256
TAG = 18
#: One text of so many is sampled for frequent grams; from so many sampled anchors on a gram is frequent; rows aimed at in a share of one.
SAMPLED, FREQUENT, SHARE = 64, 1000, 20_000
#: Blocks that a map task remembers, so that copies in later slices don't travel.
REMEMBERED = 1 << 16
_draw = np.random.default_rng(3)
VALUES = _draw.integers(1, 1 << 63, (2, 256), dtype=np.uint64)
SPANS = "doc long, tag int, start int, end int, anchor int, gram long, blocks int"


def prefix(raw: np.ndarray, which: int = 0) -> np.ndarray:
    up, _ = POWERS.to(len(raw) + 1)
    out = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum(VALUES[which][raw] * up[: len(raw)], out=out[1:])
    return out


def hashes(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    return mix((sums[end] - sums[start]) * POWERS.to(len(sums))[1][start])


def anchored_blocks(raw: np.ndarray, bounds: np.ndarray, window: int = WINDOW, gram: int = GRAM):
    """Of at most 2^24 bytes of texts in a row with these bounds: text, first and last window start, anchor, gram and block hash of each anchor."""
    starts = np.arange(len(raw) - window + 1)
    text = np.searchsorted(bounds, starts, side="right") - 1
    inside = starts + window <= bounds[text + 1]
    if not inside.any():
        return (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),) * 2
    sums = prefix(raw)
    n = len(raw) - gram + 1
    grams = hashes(sums, np.arange(n), np.arange(n) + gram)
    low = np.uint64((1 << 24) - 1)
    best = (grams & ~low) | np.arange(n, dtype=np.uint64)
    width, want = 1, window - gram + 1
    while 2 * width <= want:
        best = np.minimum(best[:-width], best[width:])
        width *= 2
    if width < want:
        best = np.minimum(best[: len(best) - (want - width)], best[want - width :])
    anchor = (best & low).astype(np.int64)[inside]
    starts, text = starts[inside], text[inside]
    new = np.flatnonzero(np.concatenate([[True], (anchor[1:] != anchor[:-1]) | (text[1:] != text[:-1]) | (starts[1:] != starts[:-1] + 1)]))
    last = np.append(new[1:], len(starts)) - 1
    first, final, anchor, text = starts[new], starts[last], anchor[new], text[new]
    block = mix(hashes(sums, first, final + window) + ((anchor - first) * 512 + (final - first)).astype(np.uint64))
    return text, first, final, anchor, grams[anchor], block


def pack(tag, start, left, length):
    """A document's tag, a block's start, its anchor's place and length, ordered by tag and start."""
    return (tag.astype(np.int64) << 45) | (start.astype(np.int64) << 14) | (left.astype(np.int64) << 7) | length.astype(np.int64)


def batch_of(columns: dict) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in columns.values()], names=list(columns))


def span_rows(doc, tag, start, end, anchor=None, gram=None, blocks=None) -> pa.RecordBatch:
    zero = np.zeros(len(doc), np.int32)
    cols = {"doc": doc.astype(np.int64), "tag": tag, "start": start, "end": end, "anchor": zero if anchor is None else anchor, "gram": np.zeros(len(doc), np.int64) if gram is None else gram, "blocks": zero if blocks is None else blocks}
    return batch_of({k: v if k in ("doc", "gram") else np.asarray(v).astype(np.int32) for k, v in cols.items()})


def keyed_doc():
    """An id that is never null: rows without one by a digest of their texts."""
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63)) + F.shiftrightunsigned(F.xxhash64(F.lit(1), text_of()), 2))


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, doc, tag, text: ids without nulls, and bits of digest that tell the texts of one id apart."""
    return docs.select("doc_id", keyed_doc().alias("doc"), F.shiftrightunsigned(F.xxhash64(text_of()), 64 - TAG).cast("int").alias("tag"), text_of().alias("text"))


def slices(batch, most: int = 1 << 20):
    """(first row, bytes in a row, bounds, place of the bytes in the first text) of slices of an Arrow batch of texts.

    A text above so many bytes comes in pieces that overlap by WINDOW - 1, so each of its windows lies in one of them.
    """
    column = batch.column("text").cast(pa.large_string()) if batch.num_rows else None
    if column is None:
        return
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None and offsets[-1] else np.zeros(0, np.uint8)
    a = 0
    while a < len(column):
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + most, side="right")) - 1)
        if offsets[b] - offsets[a] <= most:
            yield a, data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], 0
        else:
            for at in range(0, int(offsets[b] - offsets[a]) - WINDOW + 1, most - WINDOW + 1):
                piece = data[offsets[a] + at : min(offsets[a] + at + most, offsets[b])]
                yield a, piece, np.array([0, len(piece)]), at
        a = b


def frequent_grams(docs: DataFrame) -> dict[int, int]:
    """Grams that many anchors of a sample of texts have, with the number of shares they are dealt in: at most 10,000."""

    def emit(batches):
        for batch in batches:
            for _, raw, bounds, _ in slices(batch):
                if len(raw) >= WINDOW:
                    yield batch_of({"gram": anchored_blocks(raw, bounds)[4].view(np.int64)})

    some = docs.where(F.pmod(F.xxhash64("doc_id", F.length("text")), F.lit(SAMPLED)) == 0).select(text_of().alias("text"))
    n = some.mapInArrow(emit, "gram long").groupBy("gram").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= FREQUENT)
    return {r["gram"]: -(-r["n"] * SAMPLED // SHARE) for r in n.orderBy(F.desc("n")).limit(10_000).collect()}


def first_digits(docs: DataFrame) -> DataFrame:
    """Spans (SPANS): with blocks = 0 covered ones, else blocks that share a gram with others and come first."""
    frequent = frequent_grams(docs)
    hot = np.array(sorted(frequent), np.int64)
    shares = np.array([frequent[g] for g in hot.tolist()], np.uint64)

    def among(x, known):
        """Which values of x are known, and their places there; known is sorted."""
        at = np.minimum(np.searchsorted(known, x), max(0, len(known) - 1))
        return (known[at] == x) if len(known) else np.zeros(len(x), bool), at

    def emit(batches):
        copied = (np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64))  # blocks seen twice, with the least place that was sent
        for batch in batches:
            doc, tag = (batch.column(c).to_numpy() for c in ("doc", "tag"))
            for a, raw, bounds, at in slices(batch):
                if len(raw) < WINDOW:
                    continue
                text, first, final, anchor, gram, block = anchored_blocks(raw, bounds)
                if not len(text):
                    continue
                d, t = doc[a:][text], tag[a:][text]
                p = pack(t, first - bounds[text] + at, anchor - first, final - first)
                order = np.lexsort((p, d, block, gram))
                same = np.concatenate([[False], (gram[order][1:] == gram[order][:-1]) & (block[order][1:] == block[order][:-1])])
                # A later equal block of these texts is covered here and now; it travels by document.
                same &= np.concatenate([[False], (d[order][1:] != d[order][:-1]) | (p[order][1:] != p[order][:-1])])
                known, at = among(block[order], copied[0])
                if known.any():
                    sent, place = copied[1][at], copied[2][at]
                    same |= known & ((d[order] > sent) | ((d[order] == sent) & (p[order] > place)))
                once, again = order[~same], order[same]
                twice = once[among(block[once], np.unique(block[again]))[0]]
                if len(twice):
                    b, x, y = (np.concatenate([old, new[twice]]) for old, new in zip(copied, (block, d, p), strict=True))
                    by = np.lexsort((y, x, b))
                    by = by[np.concatenate([[True], b[by][1:] != b[by][:-1]])]
                    copied = tuple(v[by][-REMEMBERED:] for v in (b, x, y))
                key = gram[once].view(np.int64).copy()
                dealt, at = among(key, hot)
                key[dealt] = mix(gram[once][dealt] + np.uint64(1) + block[once][dealt] % shares[at[dealt]]).view(np.int64)
                yield batch_of({"key": key, "block": block[once].view(np.int64), "doc": d[once], "p": p[once], "covered": np.zeros(len(once), bool)})
                if len(again):
                    yield batch_of({"key": mix(d[again].view(np.uint64) + again.astype(np.uint64)).view(np.int64), "block": np.zeros(len(again), np.int64), "doc": d[again], "p": p[again], "covered": np.ones(len(again), bool)})

    def unpacked(p):
        tag, start, left, length = p >> 45, (p >> 14) & ((1 << 31) - 1), (p >> 7) & 127, p & 127
        return tag, start, start + length + WINDOW, start + left

    def settle(batches):
        got = []
        for batch in batches:
            covered = batch.column("covered").to_numpy(zero_copy_only=False)
            if covered.any():
                tag, start, end, _ = unpacked(batch.column("p").to_numpy()[covered])
                yield span_rows(batch.column("doc").to_numpy()[covered], tag, start, end)
            got.append([batch.column(c).to_numpy()[~covered] for c in ("key", "block", "doc", "p")])
        if not got:
            return
        gram, block, doc, p = (np.concatenate(x) for x in zip(*got, strict=True))
        del got
        if not len(gram):
            return
        order = np.lexsort((p, doc, block, gram))
        gram, block, doc, p = gram[order], block[order], doc[order], p[order]
        new_gram = np.concatenate([[True], gram[1:] != gram[:-1]])
        new_block = new_gram | np.concatenate([[True], block[1:] != block[:-1]])
        group = np.cumsum(new_gram) - 1
        distinct = np.bincount(group, new_block).astype(np.int64)[group]
        distinct[among(gram, dealt_keys)[0]] = BLOCKS + 1  # other blocks of the gram are in other shares
        head = np.flatnonzero(new_block)
        first = np.repeat(head, np.diff(np.append(head, len(gram))))
        later = (doc != doc[first]) | (p != p[first])  # not an equal row
        for mask, flagged in ((later, False), (new_block & (distinct > 1), True)):
            x = np.flatnonzero(mask)
            for a in range(0, len(x), 1 << 18):
                y = x[a : a + (1 << 18)]
                tag, start, end, anchor = unpacked(p[y])
                yield span_rows(doc[y], tag, start, end, anchor, gram[y], distinct[y]) if flagged else span_rows(doc[y], tag, start, end)

    dealt_keys = np.unique(np.concatenate([np.zeros(0, np.int64), *(mix(np.full(int(n), g, np.int64).view(np.uint64) + np.uint64(1) + np.arange(n, dtype=np.uint64)).view(np.int64) for g, n in zip(hot.tolist(), shares.tolist(), strict=True))]))
    rows = keyed(docs).select("doc", "tag", "text").mapInArrow(emit, "key long, block long, doc long, p long, covered boolean")
    return rows.repartition(partitions(docs), "key").mapInArrow(settle, SPANS)


def pieces(batch, most: int = 1 << 20):
    """(bytes, places of the found blocks in them, row, number of the block) of parts of an Arrow batch(text, found(start, ...)).

    No block is longer than 2 * WINDOW, so parts that overlap by as much hold every one of them, however long a text is.
    """
    column, found = batch.column("text").cast(pa.large_string()), batch.column("found")
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2], np.uint8)
    row = np.repeat(np.arange(batch.num_rows), found.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64))
    at = offsets[row] + found.flatten().field("start").to_numpy()
    step = most - 2 * WINDOW
    part = at // step
    order = np.argsort(part, kind="stable")
    heads = np.flatnonzero(np.concatenate([[True], part[order][1:] != part[order][:-1]])) if len(order) else []
    for which in np.split(order, heads[1:]) if len(order) else ():
        base = int(part[which[0]]) * step
        yield data[base : base + most], at[which] - base, row[which], which


def stretches_of(raw: np.ndarray, start: np.ndarray, end: np.ndarray) -> pa.Array:
    """raw[start:end] of each, as an Arrow array of bytes."""
    size = end - start
    bounds = np.concatenate([[0], np.cumsum(size)])
    place = np.repeat(start - bounds[:-1], size) + np.arange(bounds[-1])
    return pa.Array.from_buffers(pa.binary(), len(start), [None, pa.py_buffer(bounds.astype(np.int32)), pa.py_buffer(raw[place])])


def cut(docs: DataFrame, blocks: DataFrame, by_core: bool) -> DataFrame:
    """key, key2, doc, tag, start, bytes: the blocks' bytes under their gram, or those of each class of their windows under its core."""

    def emit(batches):
        for batch in batches:
            fields = batch.column("found").flatten()
            end, start, anchor, gram = (fields.field(c).to_numpy().astype(np.int64) for c in ("end", "start", "anchor", "gram"))
            for raw, at, row, which in pieces(batch):
                most, least = (anchor - start)[which], (anchor - end)[which] + WINDOW  # places of the anchor in the windows
                out = []
                if not by_core:
                    out.append((gram[which], np.zeros(len(which), np.int64), row, start[which], at, at + (end - start)[which]))
                for low in range(0, WINDOW - GRAM + 1, CLASS) if by_core else ():
                    high = min(low + CLASS - 1, WINDOW - GRAM)
                    i = np.flatnonzero((most >= low) & (least <= high))
                    middle = at[i] + most[i]
                    keys = (mix(hashes(prefix(raw, k), middle - low, middle + WINDOW - high) + np.uint64(low + 1)).view(np.int64) for k in (0, 1))
                    far, near = np.minimum(most[i], high), np.maximum(least[i], low)
                    out.append((*keys, row[i], anchor[which[i]] - far, middle - far, middle - near + WINDOW))
                key, key2, r, s, a, b = (np.concatenate(x) for x in zip(*out, strict=True))
                rows = pa.array(r)
                yield batch_of({"key": key, "key2": key2, "doc": batch.column("doc").take(rows), "tag": batch.column("tag").take(rows), "start": s.astype(np.int32), "bytes": stretches_of(raw, a, b)})

    found = blocks.groupBy("doc", "tag").agg(F.collect_list(F.struct("start", "end", "anchor", "gram")).alias("found"))
    rows = keyed(docs).join(found, ["doc", "tag"]).select("doc", "tag", "text", "found")
    return rows.mapInArrow(emit, "key long, key2 long, doc long, tag int, start int, bytes binary")


def ordered(t: pa.Table, each_key: bool, verified: bool = True):
    """The windows of rows(key, key2, doc, tag, start, bytes) in order: covered spans, and the first window of each group with its hashes.

    each_key: only windows of rows with one key are compared. verified: equal hashes are compared by their bytes.
    """
    doc, tag, start = (t.column(c).to_numpy() for c in ("doc", "tag", "start"))
    data = t.column("bytes").combine_chunks()
    data = data.chunk(0) if isinstance(data, pa.ChunkedArray) else data
    offsets = np.frombuffer(data.buffers()[1], np.int32)[data.offset : data.offset + len(data) + 1].astype(np.int64)
    raw = np.frombuffer(data.buffers()[2], np.uint8)[offsets[0] : offsets[-1]]
    offsets = offsets - offsets[0]
    count = np.diff(offsets) - WINDOW + 1
    item = np.repeat(np.arange(len(count)), count)
    nth = np.arange(len(item)) - np.repeat(np.cumsum(count) - count, count)
    at = offsets[item] + nth
    own = hashes(prefix(raw), at, at + WINDOW)
    if each_key:
        own = mix(own + mix(t.column("key").to_numpy().view(np.uint64) + mix(t.column("key2").to_numpy().view(np.uint64)))[item])
    where = (doc[item], tag[item], start[item] + nth)
    by = np.lexsort((where[2], where[1], where[0], own))
    new = np.concatenate([[True], own[by][1:] != own[by][:-1]])
    head = np.flatnonzero(new)
    first = by[np.repeat(head, np.diff(np.append(head, len(by))))]
    cand = np.flatnonzero((where[0][by] != where[0][first]) | (where[1][by] != where[1][first]) | (where[2][by] != where[2][first]))
    x, y = by[cand], first[cand]
    view = np.lib.stride_tricks.sliding_window_view(raw, WINDOW)
    same = np.concatenate([(view[at[x[i : i + 50000]]] == view[at[y[i : i + 50000]]]).all(axis=1) for i in range(0, len(x), 50000)]) if len(x) else np.zeros(0, bool)
    x = np.sort(x[same])
    cuts = np.flatnonzero(np.concatenate([[True], (np.diff(x) != 1) | (item[x[1:]] != item[x[:-1]])])) if len(x) else np.zeros(0, np.int64)
    a, b = x[cuts], x[np.append(cuts[1:], len(x)) - 1] if len(x) else x  # neighbouring windows of a row as one span
    spans = {"doc": doc[item[a]], "tag": tag[item[a]], "start": where[2][a].astype(np.int32), "end": (where[2][b] + WINDOW).astype(np.int32)}
    left = by[head]
    firsts = {"key": own[left].view(np.int64), "key2": hashes(prefix(raw, 1), at[left], at[left] + WINDOW).view(np.int64), "doc": where[0][left], "tag": where[1][left], "start": where[2][left].astype(np.int32)}
    return spans, firsts


def runs(batches, size: int = 1 << 14):
    """Tables of about so many rows (more where a key has more) from batches in order of key, no key in two of them."""
    kept: list = []
    for batch in batches:
        if batch.num_rows:
            kept.append(pa.Table.from_batches([batch]))
        while sum(map(len, kept)) > size:
            t = pa.concat_tables(kept).combine_chunks()
            key = t.column("key").to_numpy()
            heads = np.flatnonzero(key[1:] != key[:-1]) + 1
            at = heads[np.searchsorted(heads, size, side="right") - 1] if len(heads) and heads[0] <= size else heads[0] if len(heads) else 0
            kept = [t.slice(int(at))]
            if not at:
                break
            yield t.slice(0, int(at)).combine_chunks()
    if kept and sum(map(len, kept)):
        yield pa.concat_tables(kept).combine_chunks()


def in_order(rows: DataFrame) -> DataFrame:
    """Covered spans (doc, tag, start, end) among the windows of the rows of each key; no key has more than BLOCKS rows."""

    def order(batches):
        for t in runs(batches):
            spans, _ = ordered(t, True)
            if len(spans["doc"]):
                yield batch_of(spans)

    return rows.repartition(partitions(rows), "key").sortWithinPartitions("key").mapInArrow(order, "doc long, tag int, start int, end int")


def frequent_cores(rows: DataFrame) -> DataFrame:
    """The same for cores of any number of rows (rows with n, that number): shares of a core give each window once, to meet by its hash."""

    def order(batches):
        for t in runs(batches):
            spans, firsts = ordered(t, False)
            zero = np.zeros(len(spans["doc"]), np.int64)
            yield batch_of({"key": zero, "key2": zero} | spans)
            yield batch_of(firsts | {"end": np.full(len(firsts["doc"]), -1, np.int32)}).select(["key", "key2", "doc", "tag", "start", "end"])

    share = F.pmod(F.xxhash64("doc", "start"), F.ceil(F.col("n") / SHARE))
    rows = rows.withColumn("key", F.xxhash64("key", "key2", share)).drop("n")
    found = stored(rows.repartition(partitions(rows), "key").sortWithinPartitions("key").mapInArrow(order, "key long, key2 long, doc long, tag int, start int, end int"), "windows")
    open_, place = found.where("end < 0"), F.struct("doc", "tag", "start")
    first = stored(open_.groupBy("key", "key2").agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("first")).where("n > 1"), "first")
    later = meeting(open_, first, ["key", "key2"]).where(place != F.col("first"))
    return found.where("end >= 0").select("doc", "tag", "start", "end").union(later.select("doc", "tag", "start", (F.col("start") + WINDOW).alias("end")))


def window_order(docs: DataFrame, blocks: DataFrame) -> DataFrame:
    """Covered spans among the windows of these blocks (SPANS, blocks > 1): doc, tag, start, end."""
    few, many = blocks.where(F.col("blocks") <= BLOCKS), blocks.where(F.col("blocks") > BLOCKS)
    out = in_order(cut(docs, few, False))
    within = may_match(docs, keyed_doc(), many, F.col("doc"))
    cores = stored(cut(within, many, True), "cores")
    counts = cores.groupBy("key", "key2").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    shared = stored(meeting(cores, stored(counts, "counts"), ["key", "key2"]), "shared")
    return out.union(in_order(shared.where(F.col("n") <= BLOCKS).drop("n"))).union(frequent_cores(shared.where(F.col("n") > BLOCKS)))


def covered(docs: DataFrame) -> DataFrame:
    """doc, tag, start, end: spans of bytes that an earlier equal string covers; they may overlap."""
    found = stored(first_digits(docs), "blocks")
    whole = found.where("blocks = 0").select("doc", "tag", "start", "end")
    parts = stored(window_order(docs, found.where("blocks > 0")), "spans")
    return whole.union(parts)


def merged(start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs of spans that overlap or touch."""
    by = np.argsort(start, kind="stable")
    start, end = start[by], np.maximum.accumulate(end[by])
    new = np.flatnonzero(np.concatenate([[True], start[1:] > end[:-1]]))
    return start[new], end[np.append(new[1:], len(start)) - 1]


def without_repeats(docs: DataFrame, keep_bytes: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept, the remaining bytes)."""
    spans = covered(docs).groupBy("doc", "tag").agg(F.collect_set(F.struct("start", "end")).alias("spans"))
    rows = keyed(docs).join(spans, ["doc", "tag"], "left")
    kind = docs.schema["doc_id"].dataType.simpleString()

    def remove(batches):
        for batch in batches:
            out = []
            for text, spans in zip(batch.column("text"), batch.column("spans"), strict=True):
                raw = text.as_buffer().to_pybytes()
                removed, runs = 0, 0
                if spans.is_valid and len(spans):
                    v = spans.values
                    a, b = merged(v.field("start").to_numpy(), v.field("end").to_numpy())
                    runs, removed = len(a), int((b - a).sum())
                    edges = [0, *[x for p in zip(a.tolist(), b.tolist(), strict=True) for x in p], len(raw)]
                    kept = b"".join(raw[i:j] for i, j in zip(edges[::2], edges[1::2], strict=True))
                else:
                    kept = raw
                out.append((len(raw), removed, runs, hashlib.sha256(kept).hexdigest(), *[kept] * keep_bytes))
            cols = list(zip(*out, strict=True)) or [[]] * (4 + keep_bytes)
            yield batch_of({"doc_id": batch.column("doc_id")} | {k: pa.array(v, t) for k, v, t in zip(("n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"), cols, (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()), strict=False)})

    return rows.select("doc_id", "text", "spans").mapInArrow(remove, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * keep_bytes)


def op3_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return without_repeats(table(spark, sf_dir, "documents"))
