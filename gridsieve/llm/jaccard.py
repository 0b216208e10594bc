"""Exact self-join of word shingle sets by Jaccard similarity: universe-partition pigeonhole.

Two sets with similarity of at least 0.8 differ in at most a ninth of the sum of their sizes. Sizes fall
into bands; the hash range of tokens is cut into segments by band, one more than the differences that are possible, so
two similar sets agree in some whole segment. A segment may instead tolerate one difference and stand
for two: then it is indexed with its one-deletion neighbourhood. How many segments of a band do so is chosen
by cost, from the number of sets and the share of tokens that several sets hold. Segments without
tokens say nothing; a few spare ones are added so that sets needn't be indexed by their empty ones.

Sets with equal contents are one node. Of all groups of nodes with an equal segment the least node is the centre, and
the groups of one centre are one bucket. A bucket is dealt out in blocks of bounded size, each with the centre, and a task links the members of
its block exactly: pairs already connected, of sizes too far apart or with parity sketches too far apart (whose distance
never exceeds the true difference) are passed over, and only links that connect are returned. Then components are taken, and buckets
of several blocks whose members are all in one component are done, as copies are. In the others only members outside the bucket's largest
component can bring a new link: their blocks meet each other and the rest, with the components known so far as a start, so a task
returns only links between components. Nothing is capped and no group's pairs are written out.

Segments that are frequent in a sample of texts are dealt in shares that know their centre, so that no segment is one task.

Cases: null and blank texts have an empty set, size 0, and are alone; shorter texts than a shingle are one
shingle; equal rows are one node; an empty table gives no rows; further columns of the input are ignored. Rows with a null doc_id
link by their texts like others; component_id passes nulls over and is null where a component has no other ids. Of each
component one row is kept: least doc_id, nulls last, then the least hash of its text, then of all its columns. Blank rows that repeat
a doc_id and text are one; those without a doc_id all stay, as nothing says that they are the same.
Sets are named by 64 of their 128 digest bits in the index (about 2e-17 n^2 expected ambiguities).
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import FREQUENT_KEYS, may_match, partitions, stored, table, text_of
from .graph import components
from .shingles import common, mix, set_digest, shingle_sets

#: Cost of comparing two sketches against that of one index entry, block of a group, share of tokens sampled for the cost model.
COMPARE, BLOCK, SAMPLED = 0.002, 512, 64
#: Shingles of a block's members together, by which blocks of long texts have fewer members.
BLOCK_SHINGLES = 1 << 22
#: One text of so many is sampled for frequent segments; a segment is frequent from so many sampled entries on; entries aimed at in a share of one.
TEXTS_SAMPLED, FREQUENT, SHARE = 64, 1000, 50_000
MOST_TOKENS = 1 << 26


def bands() -> np.ndarray:
    """Least size of each band; a set's partners that are larger lie in its band or the next."""
    out = [1]
    while out[-1] < MOST_TOKENS:
        out.append(max(out[-1], out[-1] * 5 // 4) + 1)
    return np.array(out, np.int64)


BANDS = bands()


@dataclass(frozen=True)
class Layout:
    """Of a band: the most differences, and its numbers of exact segments and of those that tolerate one."""

    differences: int
    exact: int
    tolerant: int

    @property
    def segments(self) -> int:
        return self.exact + self.tolerant


def layout(band: int, sets: int = 0, shared: float = 0.0) -> Layout:
    """The cheapest layout: entries of a set, plus the comparisons that chance agreements bring."""
    low, high = int(BANDS[band]), int(BANDS[band + 1]) - 1
    h = high // 4  # a ninth of size and 5/4 size
    best = None
    for tolerant in sorted({0, (h + 1) // 8, (h + 1) // 4, (h + 1) // 2}):
        exact = h + 1 - 2 * tolerant
        m = max(1, exact + tolerant)
        empty = m * math.exp(-low / m)
        spare = min(math.ceil(empty + 2 * math.sqrt(empty)), max(1, (h + 1) // 4)) if h else 0
        exact += spare
        if exact + tolerant < 1:
            continue
        t = high / (exact + tolerant)
        chance = lambda k: min(1.0, shared ** max(k, 0)) if shared else 0.0
        cost = exact * (1 + COMPARE * sets * chance(t)) + tolerant * (t + 1) * (1 + COMPARE * sets * chance(t - 1))
        if best is None or cost < best[0]:
            best = cost, Layout(h, exact, tolerant)
    return best[1]


def segment_keys(s: np.ndarray, band: int, plan: Layout) -> np.ndarray:
    """The keys by which a set is indexed under a band's layout."""
    m = plan.segments
    seg = ((s >> np.uint64(32)) * np.uint64(m)) >> np.uint64(32)  # tokens are sorted, so segments are runs
    seg = seg.astype(np.int64)
    count = np.bincount(seg, minlength=m)
    total = np.zeros(m, np.uint64)
    token = mix(s ^ np.uint64(0x5851F42D4C957F2D))
    some = np.flatnonzero(count)
    if len(some):
        total[some] = np.add.reduceat(token, (np.cumsum(count) - count)[some])
    name = lambda j, h, n: mix(h + mix((j.astype(np.uint64) << np.uint64(20)) + np.uint64(band * 977 + 13)) + n.astype(np.uint64))
    j = np.arange(m)
    tolerant = j < plan.tolerant
    good = np.where(tolerant, 2 * (count > 1), count > 0).sum() > plan.differences
    own = j[(count > 0) | (not good)]
    keys = [name(own, total[own], count[own])]
    if plan.tolerant:
        less = tolerant[seg] & ((count[seg] > 1) | (not good))
        keys.append(name(seg[less], total[seg[less]] - token[less], count[seg[less]] - 1))
    return np.concatenate(keys)


def index_keys(s: np.ndarray, layouts: dict[int, Layout]) -> np.ndarray:
    """Keys under the set's own band, and the one below where a smaller partner may lie there."""
    band = int(np.searchsorted(BANDS, len(s), side="right")) - 1
    keys = [segment_keys(s, band, layouts[band])]
    if band and 5 * (int(BANDS[band]) - 1) >= 4 * len(s) and band - 1 in layouts:
        keys.append(segment_keys(s, band - 1, layouts[band - 1]))
    return np.unique(np.concatenate(keys))


def sketches(sets: list[np.ndarray]) -> np.ndarray:
    """Parities of the counts of tokens in so many cells, for all sets of a task, that sets just below the bound are told apart."""
    bits = 1 << max(6, (16 * max(map(len, sets)) - 1).bit_length())
    out = np.zeros((len(sets), bits // 8), np.uint8)
    for i, s in enumerate(sets):
        cell = (mix(s + np.uint64(99)) & np.uint64(bits - 1)).astype(np.int64)
        odd = np.flatnonzero(np.bincount(cell, minlength=1) & 1)
        np.bitwise_xor.at(out[i], odd >> 3, (1 << (odd & 7)).astype(np.uint8))
    return out.view(np.uint64)


def similar(n_a, n_b, inter, percent: int = 80):
    return 100 * inter >= percent * (n_a + n_b - inter)


def text_batches(batch, name: str = "text", most: int = 1 << 20):
    """(from, to, texts as bytes) of slices of an Arrow batch."""
    texts, start, total = [], 0, 0
    for i, x in enumerate(batch.column(name)):
        t = x.as_buffer().to_pybytes() if x.is_valid else b""
        texts.append(t)
        total += len(t)
        if total >= most:
            yield start, i + 1, texts
            texts, start, total = [], i + 1, 0
    if texts:
        yield start, batch.num_rows, texts


def row_of():
    """A hash that names a row by doc_id and text; never null."""
    return F.xxhash64("doc_id", text_of())


def described(docs: DataFrame) -> DataFrame:
    """doc_id, row, n_shingles, node and node2 (the set's digest), sample (of the tokens)."""

    def describe(batches):
        for batch in batches:
            own = batch.column("doc_id")
            for a, b, texts in text_batches(batch):
                sets = shingle_sets(texts)
                digests = [set_digest(s) for s in sets]
                yield pa.RecordBatch.from_arrays(
                    [own.slice(a, b - a), batch.column("row").slice(a, b - a), pa.array(map(len, sets), pa.int64()), pa.array([d[0] for d in digests], pa.int64()), pa.array([d[1] for d in digests], pa.int64()), pa.array([s[s % np.uint64(SAMPLED) == 0].view(np.int64) for s in sets], pa.list_(pa.int64()))],
                    names=["doc_id", "row", "n_shingles", "node", "node2", "sample"],
                )

    rows = docs.select("doc_id", row_of().alias("row"), text_of().alias("text"))
    return rows.mapInArrow(describe, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, row long, n_shingles long, node long, node2 long, sample array<long>")


def band_of(size):
    """Number of the size's band, by the (few) band bounds."""
    return F.size(F.filter(F.array(*[F.lit(int(x)) for x in BANDS]), lambda x: x <= size)) - 1


def layouts_of(nodes: DataFrame) -> dict[int, Layout]:
    """Each band's layout from counts over all sets: the sets of a band, the share of sampled tokens that several hold."""
    rows = nodes.withColumn("band", band_of(F.col("n_shingles")))
    sets = {r["band"]: r["n"] for r in rows.groupBy("band").agg(F.count(F.lit(1)).alias("n")).collect()}
    tokens = rows.select("band", F.explode("sample").alias("t")).groupBy("band", "t").agg(F.count(F.lit(1)).alias("n"))
    shared = {r["band"]: r["s"] for r in tokens.groupBy("band").agg((F.sum(F.when(F.col("n") > 1, F.col("n")).otherwise(0)) / F.sum("n")).alias("s")).collect()}
    wanted = {b for x in sets for b in (x, x - 1) if b >= 0}
    return {b: layout(b, sets.get(b, 0) + sets.get(b + 1, 0), min(0.95, shared.get(b, 0.0) or 0.0)) for b in wanted}


def entry_batches(batches, layouts: dict[int, Layout]):
    """(keys, nodes) of the index entries of each slice of batches(text); copies within a task are indexed once."""
    seen: set[int] = set()
    for batch in batches:
        for _, _, texts in text_batches(batch):
            keys, nodes = [], []
            for s in shingle_sets(texts):
                if len(s) and (d := set_digest(s)[0]) not in seen:
                    if len(seen) < 1 << 20:
                        seen.add(d)
                    k = index_keys(s, layouts)
                    keys.append(k)
                    nodes.append(np.full(len(k), d, np.int64))
            if keys:
                yield np.concatenate(keys).view(np.int64), np.concatenate(nodes)


def frequent_segments(docs: DataFrame, layouts: dict[int, Layout]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Keys (sorted) that many of a sample of texts have, the number of shares each is dealt in, and the node that is its centre."""

    def emit(batches):
        for keys, nodes in entry_batches(batches, layouts):
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(nodes)], names=["group", "node"])

    some = docs.where(F.pmod(F.xxhash64("doc_id", F.length("text")), F.lit(TEXTS_SAMPLED)) == 0).select(text_of().alias("text"))
    found = some.mapInArrow(emit, "group long, node long").groupBy("group").agg(F.count(F.lit(1)).alias("n"), F.min("node").alias("centre")).where(F.col("n") >= FREQUENT)
    rows = sorted((r["group"], -(-r["n"] * TEXTS_SAMPLED // SHARE), r["centre"]) for r in found.orderBy(F.desc("n")).limit(FREQUENT_KEYS).collect())
    key, shares, centre = (np.array([r[i] for r in rows], np.int64) for i in range(3))
    return key, shares, centre


def share_key(key: np.ndarray, share: np.ndarray) -> np.ndarray:
    return mix(key.view(np.uint64) + np.uint64(1) + share.astype(np.uint64)).view(np.int64)


def segment_stars(docs: DataFrame, layouts: dict[int, Layout]) -> DataFrame:
    """centre, node: every node with the centre of each group of nodes that have an equal segment, itself included."""
    frequent, shares, centres = frequent_segments(docs, layouts)
    dealt = [share_key(np.full(n, k, np.int64), np.arange(n)) for k, n in zip(frequent.tolist(), shares.tolist(), strict=True)]
    of = np.repeat(centres, shares)
    dealt = np.concatenate([np.zeros(0, np.int64), *dealt])
    by = np.argsort(dealt)
    dealt, of = dealt[by], of[by]

    def entries(batches):
        for keys, nodes in entry_batches(batches, layouts):
            if len(frequent):
                at = np.minimum(np.searchsorted(frequent, keys), len(frequent) - 1)
                hot = frequent[at] == keys
                keys = np.where(hot, share_key(keys, nodes.view(np.uint64) % shares[at].view(np.uint64)), keys)
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(nodes)], names=["group", "node"])

    def grouped(batches):
        got = [(b.column("group").to_numpy(), b.column("node").to_numpy()) for b in batches]
        if not got:
            return
        key, node = (np.concatenate(x) for x in zip(*got, strict=True))
        del got
        order = np.lexsort((node, key))
        key, node = key[order], node[order]
        new = np.concatenate([[True], (key[1:] != key[:-1]) | (node[1:] != node[:-1])])
        key, node = key[new], node[new]
        head = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        size = np.diff(np.append(head, len(key)))
        many, centre = size > 1, node[head]
        if len(dealt):
            at = np.minimum(np.searchsorted(dealt, key[head]), len(dealt) - 1)
            share = dealt[at] == key[head]
            many, centre = many | share, np.where(share, of[at], centre)
        many, centre = np.repeat(many, size), np.repeat(centre, size)
        pairs = np.unique(np.stack([centre[many], node[many]]), axis=1)
        for a in range(0, pairs.shape[1], 1 << 17):
            yield pa.RecordBatch.from_arrays([pa.array(pairs[0, a : a + (1 << 17)]), pa.array(pairs[1, a : a + (1 << 17)])], names=["centre", "node"])

    rows = docs.select(text_of().alias("text")).mapInArrow(entries, "group long, node long")
    return rows.repartition(partitions(docs), "group").mapInArrow(grouped, "centre long, node long")


def links_of(root: np.ndarray, block: np.ndarray, sets: list[np.ndarray], across: bool) -> tuple[np.ndarray, np.ndarray]:
    """Links between members of different roots that connect all that are connected, named by the roots; across: only pairs of different blocks are looked at."""
    order = np.argsort([len(s) for s in sets], kind="stable")
    name, block, sets = root[order], block[order], [sets[i] for i in order]
    root = np.unique(name, return_inverse=True)[1]
    size = np.array([len(s) for s in sets])
    a, b = [], []
    top = np.searchsorted(size, size * 5 // 4, side="right")
    i = 0
    while i < len(sets):
        # Sketches of sets of like size: their width follows the largest.
        j = int(np.searchsorted(size, 2 * size[i], side="right"))
        bits = sketches(sets[i : min(int(top[j - 1]), len(sets))])
        for k in range(i, j):
            near = np.arange(k + 1, top[k])
            near = near[root[near] != root[k]]
            if across:
                near = near[block[near] != block[k]]
            if len(near):
                gap = np.bitwise_count(bits[near - i] ^ bits[k - i]).sum(axis=1)
                for m in near[gap <= (size[near] + size[k]) // 9]:
                    if root[m] != root[k] and similar(size[k], size[m], common(sets[k], sets[m])):
                        root[root == root[m]] = root[k]
                        a.append(min(name[k], name[m])), b.append(max(name[k], name[m]))
        i = j
    return np.array(a, np.int64), np.array(b, np.int64)


def linked(rows: DataFrame, nodes: DataFrame, docs: DataFrame) -> DataFrame:
    """rows(centre, x, y, block, node, root) to links (a, b) between the roots in each task (centre, x, y); texts meet their nodes here."""
    wanted = rows.select("node", F.struct("centre", "x", "y", "block", "root").alias("_at")).groupBy("node").agg(F.collect_list("_at").alias("_at"))
    # A node is in no more buckets than it has index keys; its text moves once to them and once with them.
    wanted = stored(wanted.join(nodes.select("node", F.col("row").alias("_row")), "node"), "wanted")
    texts = may_match(docs.select(row_of().alias("row"), text_of().alias("text")), F.col("row"), wanted, F.col("_row"))
    rows = texts.join(wanted, F.col("row") == F.col("_row")).select("node", "text", F.explode("_at").alias("_at")).select("_at.*", "node", "text")

    def link(t: pa.Table) -> pa.Table:
        node, block, root = (t.column(c).to_numpy() for c in ("node", "block", "root"))
        sets = [shingle_sets([x.as_buffer().to_pybytes()])[0] for x in t.column("text")]
        own = np.flatnonzero([set_digest(s)[0] == n for s, n in zip(sets, node, strict=True)])  # were two rows named alike
        once = own[np.unique(node[own], return_index=True)[1]]  # a row may be repeated
        x, y = t.column("x")[0].as_py(), t.column("y")[0].as_py()
        a, b = links_of(root[once], block[once], [sets[i] for i in once], x != y)
        return pa.table({"a": a, "b": b})

    return rows.select("centre", "x", "y", "block", "root", "node", "text").groupBy("centre", "x", "y").applyInArrow(link, "a long, b long")


def by_size(rows: DataFrame, sizes: DataFrame, key: str) -> DataFrame:
    """rows with sizes(key, _n, ...) where they have one, the frequent keys by broadcast so that none is one task."""
    bound = sizes.agg(F.coalesce(F.sum("_n"), F.lit(0)).alias("_s")).first()["_s"] / FREQUENT_KEYS
    met = rows.join(F.broadcast(sizes.where(F.col("_n") > bound)), key, "left")  # fewer than FREQUENT_KEYS
    others = met.where("_n is null").select(*rows.columns).join(sizes.where(F.col("_n") <= bound), key, "left")
    return met.where("_n is not null").unionByName(others)


def of_nodes(nodes: DataFrame, roots: DataFrame, name: str) -> DataFrame:
    """nodes with the root of each, itself where it has no link."""
    return stored(nodes.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")), name)


def node_roots(stars: DataFrame, nodes: DataFrame, docs: DataFrame) -> DataFrame:
    """node, root for all nodes: their components under the links within the buckets of stars(centre, node)."""
    number = lambda n, w: F.greatest(F.ceil(F.col(n) / BLOCK), F.ceil(F.col(w) / BLOCK_SHINGLES)).cast("int")
    stars = stored(stars.join(nodes.select("node", "n_shingles"), "node"), "members")
    sizes = stars.groupBy("centre").agg(F.count(F.lit(1)).alias("_n"), F.sum("n_shingles").alias("_w")).withColumn("_blocks", number("_n", "_w"))
    sizes = stored(sizes.where("_blocks > 1").drop("_w"), "sizes")
    rows = by_size(stars, sizes, "centre").withColumn("_blocks", F.coalesce("_blocks", F.lit(1)))
    # The centre is in every block of its bucket.
    blocks = F.when(F.col("node") == F.col("centre"), F.sequence(F.lit(0), F.col("_blocks") - 1)).otherwise(F.array(F.pmod(F.xxhash64("node"), "_blocks").cast("int")))
    rows = rows.select("centre", F.explode(blocks).alias("x"), "node").select("centre", "x", F.col("x").alias("y"), F.col("x").alias("block"), "node", F.col("node").alias("root"))
    only = nodes.select("node")
    named = of_nodes(only, components(stored(linked(rows, nodes, docs), "links")), "first roots")
    if not sizes.limit(1).count():
        return named
    members = by_size(stars, sizes, "centre").where("_n is not null").join(named, "node").select("centre", "node", "root", "n_shingles")
    members = stored(members, "members")
    parts = members.groupBy("centre", "root").agg(F.count(F.lit(1)).alias("_m"), F.sum("n_shingles").alias("_w"))
    most = parts.groupBy("centre").agg(F.count(F.lit(1)).alias("_parts"), F.max_by("root", F.struct("_m", "root")).alias("_main"), F.sum("_m").alias("_n"), F.max("_m").alias("_m"), F.sum("_w").alias("_all"), F.max_by("_w", F.struct("_m", "root")).alias("_w"))
    most = most.where("_parts > 1").withColumn("_r", F.col("_n") - F.col("_m")).withColumn("_rw", F.col("_all") - F.col("_w"))
    most = stored(most.select("centre", "_main", "_n", number("_r", "_rw").alias("_rest"), number("_m", "_w").alias("_rows")), "unsettled")
    rows = by_size(members, most, "centre").where("_n is not null").withColumn("_in", F.col("root") == F.col("_main"))
    place = lambda c: F.pmod(F.xxhash64(F.lit(2), "node"), c).cast("int")
    rows = rows.withColumn("block", F.when(F.col("_in"), F.col("_rest") + place(F.col("_rows"))).otherwise(place(F.col("_rest"))))
    # Blocks of the rest meet all blocks, those of the main component only them.
    others = F.sequence(F.lit(0), F.when(F.col("_in"), F.col("_rest")).otherwise(F.col("_rest") + F.col("_rows")) - 1)
    tasks = F.transform(others, lambda k: F.struct(F.least("block", k).alias("x"), F.greatest("block", k).alias("y")))
    rows = rows.select("centre", F.explode(tasks).alias("_t"), "block", "node", "root").select("centre", "_t.x", "_t.y", "block", "node", "root")
    more = components(stored(linked(rows, nodes, docs), "links"))
    return stored(named.join(more.select(F.col("node").alias("root"), F.col("root").alias("_root")), "root", "left").select("node", F.coalesce("_root", "root").alias("root")), "roots")


def grouped(docs: DataFrame) -> DataFrame:
    """doc_id, row, n_shingles, root (of the component; null for empty sets), component_id."""
    docs = docs.select("doc_id", "text")
    every = stored(described(docs), "sets")
    full = every.where("n_shingles > 0")
    nodes = stored(full.groupBy("node").agg(F.min("doc_id").alias("doc_id"), F.min("row").alias("row"), F.first("n_shingles").alias("n_shingles"), F.first("sample").alias("sample")), "nodes")
    stars = stored(segment_stars(docs, layouts_of(nodes)).distinct(), "stars")
    named = nodes.select("node", "doc_id").join(node_roots(stars, nodes, docs), "node")
    least = named.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    named = stored(stored(named, "named").join(stored(least, "least"), "root").select("node", "root", "component_id"), "components")
    alone = every.where("n_shingles = 0").select("doc_id", "row", "n_shingles", F.lit(None).cast("long").alias("root"), F.col("doc_id").alias("component_id"))
    return full.select("doc_id", "row", "n_shingles", "node").join(named, "node").select("doc_id", "row", "n_shingles", "root", "component_id").union(alone)


def similar_components(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id: the least doc_id reachable by links."""
    return grouped(docs).select("doc_id", "n_shingles", "component_id")


def one_of_each(docs: DataFrame) -> DataFrame:
    """One row of each component, and blank rows, as the cases above say; same columns."""
    rows = stored(grouped(docs), "grouped")
    best = rows.where("root is not null").groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "row"))["row"].alias("_row")).select("_row")
    blank = rows.where("root is null").select(F.col("row").alias("_row")).distinct()
    # Blank rows without an id aren't told apart, so none of them counts as repeated.
    times = rows.where("root is not null or doc_id is not null").groupBy(F.col("row").alias("_row")).agg(F.count(F.lit(1)).alias("_n")).where("_n > 1")
    again = stored(best.union(blank).join(times, "_row", "left_semi"), "again")
    kept = stored(best.union(blank).join(again, "_row", "left_anti"), "kept")
    once = docs.join(kept, row_of() == F.col("_row"), "left_semi")
    hashed = [c for c, kind in docs.dtypes if "map<" not in kind]
    more = may_match(docs.withColumn("_own", row_of()), F.col("_own"), again, F.col("_row")).join(again, F.col("_own") == F.col("_row"), "left_semi")
    more = more.groupBy("_own").agg(F.min_by(F.struct(*docs.columns), F.xxhash64(*hashed)).alias("_one")).select("_one.*")
    return once.union(more)


ORACLE = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) >= 5 THEN list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END AS s FROM w),
t AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM s),
l AS (SELECT a.doc_id AS a, b.doc_id AS b FROM t a JOIN t b ON a.x = b.x AND a.doc_id <> b.doc_id AND a.n * 5 >= b.n * 4 AND b.n * 5 >= a.n * 4 GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))),
reach AS (SELECT doc_id AS a, doc_id AS b FROM s UNION SELECT r.a, l.b FROM reach r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS component_id FROM reach GROUP BY 1)
SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, component_id FROM s JOIN c ON c.a = s.doc_id
"""


def op6_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_components(table(spark, sf_dir, "documents"))
