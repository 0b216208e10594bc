"""Near-duplicate vectors by spherical-cap filters.

A filter is a direction; a vector passes it when their inner product exceeds a bound. Directions are a random
product code: the coordinates, turned at random, fall into blocks, each block has its own short code, and
every choice of one codeword a block is a direction. All directions that a vector passes are found by
list decoding: sums over one half of the blocks against the sorted sums over the other. Vectors meet in the filters they
share and every meeting is verified in double precision. A pair counts in the least filter that it shares, so
that links are counted once though no pair is ever written out: each task returns a row for
each of its vectors, with the least one that it is connected to by the links found there. Large filters are dealt out as pairs of blocks.

Only vectors of one label and length can link. Equal ones are one node with a count.

Cases: vectors that are null, zero or hold null or non-finite components, and those without a label, link with
nothing and are kept; repeated rows are vectors of their own, linked with each other; an empty table gives
no rows; further columns of the input are ignored.
"""

from __future__ import annotations

import functools
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table
from .graph import components

THRESHOLD = 0.93
#: Filters a vector passes on average, and at least; vectors in a filter, were they spread evenly; vectors of a filter compared at once,
#: and filters of so few that they are compared together.
PASSED, LEAST, MEET, BLOCK, SMALL = 16, 10, 2.0, 1024, 24


def cap_bound(d: int, share: float) -> float:
    """The inner product that so large a share of directions exceeds with a fixed one."""
    s = np.linspace(-1, 1, 200_001)
    density = np.clip(1 - s * s, 0, 1) ** max((d - 3) / 2, 0)
    above = np.cumsum(density[::-1])[::-1]
    return float(s[np.searchsorted(-above / above[0], -share)])


class ProductCode:
    """A random product code in d dimensions for n vectors."""

    def __init__(self, d: int, n: int, seed: int = 17):
        share = min(0.05, max(1e-8, MEET / max(n, 1)))
        filters = PASSED / share
        self.blocks = min(d, 2 if filters <= 1 << 18 else 4)
        self.words = max(2, math.ceil(filters ** (1 / self.blocks)))
        draw = np.random.default_rng([seed, d])
        self.turn = np.linalg.qr(draw.standard_normal((d, d)))[0].astype(np.float32)
        self.cuts = np.linspace(0, d, self.blocks + 1).astype(int)
        self.codes = []
        for a, b in zip(self.cuts[:-1], self.cuts[1:], strict=True):
            c = draw.standard_normal((b - a, self.words))
            self.codes.append((c / np.linalg.norm(c, axis=0) * math.sqrt((b - a) / d)).astype(np.float32))
        self.bound = cap_bound(d, share)

    def decode(self, x: np.ndarray) -> list[np.ndarray]:
        """The numbers of the filters that each unit vector passes, sorted; the best few where it passes too few."""
        x = x.astype(np.float32) @ self.turn
        scores = [x[:, a:b] @ c for a, b, c in zip(self.cuts[:-1], self.cuts[1:], self.codes, strict=True)]
        half = max(1, self.blocks // 2)
        one, two = (functools.reduce(lambda p, q: (p[:, :, None] + q[:, None, :]).reshape(len(x), -1), part) for part in (scores[:half], scores[half:] or [np.zeros((len(x), 1), np.float32)]))
        out = []
        for p, q in zip(one, two, strict=True):
            order = np.argsort(q)
            sorted_q = q[order]
            bound = self.bound
            while True:
                use = np.flatnonzero(p + sorted_q[-1] >= bound)
                at = np.searchsorted(sorted_q, bound - p[use])
                n = len(q) - at
                if n.sum() >= min(LEAST, len(p) * len(q)):
                    break
                bound -= 0.02
            places = np.repeat(at - (np.cumsum(n) - n), n) + np.arange(n.sum())
            found = np.repeat(use, n).astype(np.int64) * len(q) + order[places]
            if bound < self.bound:
                best = np.argsort(-(np.repeat(p[use], n) + sorted_q[places]), kind="stable")[:LEAST]
                found = found[best]
            out.append(np.sort(found))
        return out


@functools.lru_cache(8)
def product_code(d: int, n: int) -> ProductCode:
    return ProductCode(d, n)


def forest(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least member of each one's component under the links (a, b) of n members."""
    root = list(range(n))
    for u, v in zip(a.tolist(), b.tolist(), strict=True):
        while root[u] != u:
            root[u] = u = root[root[u]]
        while root[v] != v:
            root[v] = v = root[root[v]]
        root[max(u, v)] = min(u, v)
    for u in range(n):  # parents are never larger
        root[u] = root[root[u]]
    return np.array(root, np.int64)


def forest_of(near: np.ndarray) -> np.ndarray:
    """The same for a symmetric matrix: every member's row is read once."""
    least, left = np.arange(len(near)), near.any(axis=1)
    for head in np.flatnonzero(left).tolist():
        front = np.array([head] if left[head] else [], np.int64)
        while len(front):
            left[front] = False
            least[front] = head
            front = np.flatnonzero(near[front].any(axis=0) & left)
    return least


def meet(x: np.ndarray, count: np.ndarray, passed: list[np.ndarray], here: int, block: np.ndarray | None, threshold: float):
    """Of vectors in one filter: links that count here (with counts), and the least member that each reaches by links found here.

    Where two blocks meet, only pairs across them count.
    """
    norm = np.linalg.norm(x, axis=1)
    near = x @ x.T >= threshold * np.outer(norm, norm)
    np.fill_diagonal(near, False)
    if block is not None:
        near &= block[:, None] != block[None, :]
    before = [p[p < here] for p in passed]
    earlier = np.concatenate(before)
    new = near
    if len(earlier) and near.any():
        names, columns = np.unique(earlier, return_inverse=True)
        m = np.zeros((len(x), len(names)), np.float32)
        m[np.repeat(np.arange(len(x)), list(map(len, before))), columns] = 1
        m = m[:, m.sum(axis=0) > 1]
        new = near & (m @ m.T == 0)
    return new @ count, forest_of(near)


def meet_small(x: np.ndarray, group: np.ndarray, count: np.ndarray, passed: list[np.ndarray], here: np.ndarray, block: np.ndarray, across: np.ndarray, threshold: float):
    """The same for many filters of a few vectors each, rows in order of group: neighbours at each distance are compared at once."""
    links, found = np.zeros(len(x), np.int64), [np.zeros((2, 0), np.int64)]
    norm = np.linalg.norm(x, axis=1)
    k = 1
    while k < len(x):
        i = np.flatnonzero(group[k:] == group[:-k])
        if not len(i):
            break
        j = i + k
        use = ~across[i] | (block[i] != block[j])
        i, j = i[use], j[use]
        for a in range(0, len(i), 20_000):
            p, q = i[a : a + 20_000], j[a : a + 20_000]
            near = np.einsum("ij,ij->i", x[p], x[q]) >= threshold * norm[p] * norm[q]
            found.append(np.stack([p[near], q[near]]))
            for u, v in zip(p[near].tolist(), q[near].tolist(), strict=True):
                if np.intersect1d(passed[u], passed[v], assume_unique=True)[0] == here[u]:
                    links[u] += count[v]
                    links[v] += count[u]
        k += 1
    return links, forest(len(x), *np.concatenate(found, axis=1))


def nodes_of(vectors: DataFrame) -> DataFrame:
    """Per row: vec_id, node (null where it links with nothing), label, embedding."""
    v = F.col("embedding").cast("array<double>")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    some = F.exists(v, lambda x: x != 0)
    valid = F.coalesce(F.col("label").isNotNull() & finite & some, F.lit(False))
    key = lambda seed: F.xxhash64(F.lit(seed), F.col("label").cast("string"), F.size("embedding"), "embedding")
    return vectors.select("vec_id", F.when(valid, key(1)).alias("node"), F.when(valid, key(2)).alias("node2"), F.col("label").cast("string").alias("label"), "embedding")


def linked(nodes: DataFrame, most: int, threshold: float = THRESHOLD) -> DataFrame:
    """nodes(node, label, copies, embedding) to (node, links, least): a row for each linked node in each filter task, least being its root there."""

    def decode(batches):
        for batch in batches:
            lists = batch.column("embedding")
            sizes = lists.value_lengths().to_numpy(zero_copy_only=False)
            for d in np.unique(sizes):
                rows = np.flatnonzero(sizes == d)
                part = lists.take(pa.array(rows))
                x = part.flatten().to_numpy(zero_copy_only=False).reshape(len(rows), int(d)).astype(np.float64)
                scaled = x / np.abs(x).max(axis=1, keepdims=True)
                unit = scaled / np.linalg.norm(scaled, axis=1, keepdims=True)
                for a in range(0, len(rows), 256):
                    passed = product_code(int(d), most).decode(unit[a : a + 256])
                    n = [len(p) for p in passed]
                    of = pa.array(np.repeat(rows[a : a + 256], n))
                    yield pa.RecordBatch.from_arrays([batch.column("label").take(of), pa.array(np.repeat(np.full(len(n), d, np.int32), n)), pa.array(np.concatenate(passed)), batch.column("node").take(of), batch.column("copies").take(of), pa.array(np.repeat(np.array([x[a + i].astype(kind).tobytes() for i in range(len(n))], object), n), pa.binary()), pa.array(np.repeat(np.array([p.tobytes() for p in passed], object), n), pa.binary())], names=["label", "d", "filter", "node", "copies", "vector", "passed"])

    def compare(batches):
        got = list(batches)
        if not got:
            return
        every = pa.Table.from_batches(got).combine_chunks()
        del got
        d = every.column("d").to_numpy()
        for width in np.unique(d):
            yield from compared(every.filter(pa.array(d == width)).combine_chunks() if (d != width).any() else every, int(width))

    def compared(t, width):
        one = lambda c: t.column(c).chunk(0)
        values = np.frombuffer(b"".join(one("vector").to_pylist()), kind).reshape(-1, width).astype(np.float64)
        # Powers of two change no quotient, and keep sums of squares of very small and large vectors in range.
        values = np.ldexp(values, -np.frexp(np.abs(values).max(axis=1, keepdims=True))[1])
        lists = [np.frombuffer(v, np.int64) for v in one("passed").to_pylist()]
        label = one("label").dictionary_encode().indices.to_numpy()
        keys = [t.column(c).to_numpy() for c in ("y", "x", "filter")] + [label]
        by = np.lexsort(keys)
        key = np.stack([k[by].astype(np.int64) for k in keys])
        new = np.concatenate([[True], (key[:, 1:] != key[:, :-1]).any(axis=0)])
        heads = np.flatnonzero(new)
        sizes = np.diff(np.append(heads, len(by)))
        node, copies, block = (t.column(c).to_numpy()[by] for c in ("node", "copies", "block"))
        row = lambda rows, links, least: pa.RecordBatch.from_arrays([pa.array(node[rows]), pa.array(links.astype(np.int64)), pa.array(node[least])], names=["node", "links", "least"])
        for a, b in zip(heads[sizes > SMALL].tolist(), (heads + sizes)[sizes > SMALL].tolist(), strict=True):
            links, least = meet(values[by[a:b]], copies[a:b], [lists[i] for i in by[a:b].tolist()], int(key[2, a]), block[a:b] if key[0, a] != key[1, a] else None, threshold)
            some = np.flatnonzero((least != np.arange(b - a)) | (links > 0))
            yield row(a + some, links[some], a + least[some])
        rows = np.flatnonzero(np.repeat((sizes > 1) & (sizes <= SMALL), sizes))
        if len(rows):
            group = np.repeat(np.arange(len(heads)), sizes)[rows]
            links, least = meet_small(values[by[rows]], group, copies[rows], [lists[i] for i in by[rows].tolist()], key[2, rows], block[rows], (key[0] != key[1])[rows], threshold)
            some = np.flatnonzero((least != np.arange(len(rows))) | (links > 0))
            yield row(rows[some], links[some], rows[least[some]])

    kind = np.float64 if "double" in nodes.schema["embedding"].dataType.simpleString() else np.float32
    parts = int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = stored(nodes.repartition(parts).mapInArrow(decode, "label string, d int, filter long, node long, copies long, vector binary, passed binary"), "filters")
    full = rows.groupBy("label", "d", "filter").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1")
    rows = rows.join(full, ["label", "d", "filter"]).withColumn("_blocks", F.ceil(F.col("_n") / BLOCK).cast("int"))
    rows = rows.withColumn("block", F.pmod("node", "_blocks").cast("int"))
    tasks = F.transform(F.sequence(F.lit(0), F.col("_blocks") - 1), lambda k: F.struct(F.least("block", k).alias("x"), F.greatest("block", k).alias("y")))
    rows = rows.withColumn("_task", F.explode(tasks)).select("label", "d", "filter", F.col("_task.x").alias("x"), F.col("_task.y").alias("y"), "block", "node", "copies", "vector", "passed")
    return rows.repartition(parts, "label", "d", "filter", "x", "y").mapInArrow(compare, "node long, links long, least long")


def near_duplicates(vectors: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """vec_id, n_links, component_id, kept."""
    rows = stored(nodes_of(vectors.select("vec_id", "embedding", "label")), "vectors")
    valid = rows.where("node is not null")
    nodes = stored(valid.groupBy("node", "node2", "label").agg(F.count(F.lit(1)).alias("copies"), F.min("vec_id").alias("vec_id"), F.first("embedding").alias("embedding")), "nodes")
    most = nodes.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    met = stored(linked(nodes.select("node", "label", "copies", "embedding"), int(most), threshold), "met")
    links = met.groupBy("node").agg(F.sum("links").alias("links"))
    roots = components(met.where("node <> least").select(F.col("node").alias("a"), F.col("least").alias("b")))
    named = nodes.join(links, "node", "left").join(roots, "node", "left").select("node", "node2", "vec_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("root", "node").alias("root"))
    named = stored(named, "named")
    least = stored(named.groupBy("root").agg(F.min("vec_id").alias("component_id")), "least")
    named = stored(named.join(least, "root").select("node", "node2", "n_links", "component_id"), "classes")
    out = valid.select("vec_id", "node", "node2").join(named, ["node", "node2"]).select("vec_id", "n_links", "component_id")
    alone = rows.where("node is null").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return out.union(alone).withColumn("kept", F.col("vec_id") == F.col("component_id"))


ORACLE = """
WITH RECURSIVE v AS (SELECT row_number() OVER () AS row, vec_id, label, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e, coalesce(label IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0, false) AS valid FROM embeddings),
l AS (SELECT a.row AS a, b.row AS b, a.vec_id AS va, b.vec_id AS vb FROM v a JOIN v b ON a.label = b.label AND a.row <> b.row AND len(a.e) = len(b.e) AND a.valid AND b.valid WHERE list_cosine_similarity(a.e, b.e) >= 0.93),
reach AS (SELECT row AS a, row AS b FROM v UNION SELECT r.a, l.b FROM reach r JOIN l ON r.b = l.a),
c AS (SELECT a, min(vec_id) AS component_id FROM reach JOIN v ON v.row = reach.b GROUP BY 1)
SELECT vec_id, (SELECT count(*) FROM l WHERE l.a = v.row) AS n_links, component_id, vec_id = component_id AS kept FROM v JOIN c ON c.a = v.row
"""


def op7_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))
