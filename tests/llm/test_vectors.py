"""Near-duplicate vectors against all pairs."""

import math

import numpy as np
import pytest

from gridsieve.llm import vectors


def brute(rows):
    ids, links, root = [r["vec_id"] for r in rows], {}, {}
    by = {}
    for i, r in enumerate(rows):
        e = r["embedding"]
        root[i] = i
        links[i] = 0
        if r["label"] is not None and e and all(x is not None and math.isfinite(x) for x in e) and any(e):
            by.setdefault((r["label"], len(e)), []).append(i)

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for group in by.values():
        x = np.array([rows[i]["embedding"] for i in group], float)
        n = np.linalg.norm(x, axis=1)
        near = x @ x.T / np.outer(n, n) >= 0.93
        for a, b in zip(*np.nonzero(np.triu(near, 1))):
            i, j = group[a], group[b]
            links[i] += 1
            links[j] += 1
            p, q = sorted((find(i), find(j)), key=lambda k: ids[k])
            root[q] = p
    return {ids[i]: (links[i], ids[find(i)]) for i in links}


@pytest.fixture(scope="module")
def table(spark):
    draw = np.random.default_rng(2)
    base = draw.standard_normal((40, 16))
    rows = []
    for k in range(400):
        v = base[k % 40] + draw.standard_normal(16) * draw.choice([0, 0.05, 0.2, 0.3])
        rows.append((k, [float(np.float32(x)) for x in v], int(k % 40) % 3))
    rows += [(1000, None, 1), (1001, [0.0] * 16, 1), (1002, [1.0, None] + [0.0] * 14, 1), (1003, [float("nan")] + [1.0] * 15, 1), (1004, rows[0][1], None), (1005, [1.0, 2.0], 0), (1006, [2.0, 4.0], 0), (1007, [], 0)]
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")


def test_very_small_and_large_vectors(spark):
    """Squares that leave the range of doubles change no cosine."""
    rows = [(k, [x * s for x in v], 1) for k, (v, s) in enumerate([([1.0, 0.0, 0.2], 1e-170), ([1.0, 0.05, 0.2], 1e-170), ([0.0, 1.0, 0.0], 1e-170), ([1.0, 0.0, 0.2], 1e200), ([0.0, 1.0, 0.0], 1e250), ([0.0, 0.0, -1.0], 1.0)])]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in vectors.near_duplicates(table).collect()}
    assert got == {0: (2, 0), 1: (2, 0), 2: (1, 2), 3: (2, 0), 4: (1, 2), 5: (0, 5)}


def test_links(spark, table, sf_dir):
    for rows, block, small in ((table, 1024, 24), (table, 3, 24), (table, 1024, 1), (spark.read.parquet(f"{sf_dir}/embeddings.parquet"), 1024, 24)):
        vectors.BLOCK, vectors.SMALL = block, small
        want = brute(rows.orderBy("vec_id").collect())
        got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in vectors.near_duplicates(rows).collect()}
        assert got.keys() == want.keys()
        assert all(got[k][0] <= want[k][0] for k in want)
        assert sum(n for n, _ in got.values()) >= 0.99 * sum(n for n, _ in want.values())
        assert sum(got[k] == want[k] for k in want) >= 0.98 * len(want)
    vectors.BLOCK, vectors.SMALL = 1024, 24


def test_cases(table):
    assert vectors.near_duplicates(table.where("false")).count() == 0
    some = table.where("vec_id < 3")
    twice = vectors.near_duplicates(some.union(some)).collect()
    assert len(twice) == 6 and all(r["n_links"] >= 1 for r in twice)


def test_list_decoding_finds_all(table):
    draw = np.random.default_rng(1)
    x = draw.standard_normal((20, 24))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    for n in (500, 10**7):
        code = vectors.ProductCode(24, n)
        if code.words ** code.blocks > 10**7:
            continue
        turned = x.astype(np.float32) @ code.turn
        every = 0
        for a, b, c in zip(code.cuts[:-1], code.cuts[1:], code.codes):
            s = turned[:, a:b] @ c
            every = s if isinstance(every, int) else (every[:, :, None] + s[:, None, :]).reshape(len(x), -1)
        for row, got in zip(every, code.decode(x)):
            want = np.flatnonzero(row >= code.bound)
            assert len(want) < vectors.LEAST or set(got) == set(want)


def fans(linked):
    """Unit vectors of which just these pairs have cosine 0.95: a Gram matrix's root."""
    n = max(map(max, linked)) + 1
    gram = np.eye(n)
    for a, b in linked:
        gram[a, b] = gram[b, a] = 0.95
    for _ in range(500):  # nearest correlation matrix with the links held
        w, v = np.linalg.eigh(gram)
        gram = (v * np.maximum(w, 1e-9)) @ v.T
        np.fill_diagonal(gram, 1)
        for a, b in linked:
            gram[a, b] = gram[b, a] = 0.95
    w, v = np.linalg.eigh(gram)
    return v * np.sqrt(np.maximum(w, 0))


@pytest.mark.parametrize("linked", [[(0, 3), (1, 2), (2, 3)], [(k, k + 1) for k in range(9)], [(0, 9), (1, 8), (8, 9), (2, 7), (7, 8), (3, 7)]])
def test_task_connects_all_that_its_links_connect(linked):
    """A filter's vectors get one root for each component of the links found there."""
    x = fans(linked)
    n = len(x)
    near = x @ x.T >= 0.93 * np.outer(np.linalg.norm(x, axis=1), np.linalg.norm(x, axis=1))
    np.fill_diagonal(near, False)
    want = np.arange(n)
    for _ in range(n):
        want = np.minimum(want, np.where(near, want[None, :], n).min(axis=1))
    assert all(near[a, b] for a, b in linked)
    count, passed = np.ones(n, np.int64), [np.array([5])] * n
    links, least = vectors.meet(x, count, passed, 5, None, 0.93)
    assert (links == near.sum(axis=1)).all() and (least == want).all()
    links, least = vectors.meet_small(x, np.zeros(n, int), count, passed, np.full(n, 5), np.zeros(n, int), np.zeros(n, bool), 0.93)
    assert (links == near.sum(axis=1)).all() and (least == want).all()


def test_chains_and_bridged_groups(spark):
    """Components are those of the found links: chains of small turns, and large groups joined by one vector between them."""
    draw = np.random.default_rng(8)
    turns = [[math.cos(0.3 * k), math.sin(0.3 * k)] + [0.0] * 14 for k in draw.permutation(10)]
    left, right = np.zeros(16), np.zeros(16)
    left[2] = 1
    right[2], right[3] = math.cos(0.66), math.sin(0.66)
    groups = [c + 0.02 * draw.standard_normal(16) for c in (left, right) for _ in range(60)]
    middle = [(left + right) / 2]
    rows = [(k, [float(x) for x in v], 0) for k, v in enumerate([*turns, *groups, *middle])]
    some = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    want = brute(some.orderBy("vec_id").collect())
    assert len({c for _, c in want.values()}) == 2
    for small in (24, 1):
        vectors.SMALL = small
        got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in vectors.near_duplicates(some).collect()}
        assert {k: c for k, (_, c) in got.items()} == {k: c for k, (_, c) in want.items()}
    vectors.SMALL = 24
