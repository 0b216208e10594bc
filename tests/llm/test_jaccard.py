"""The n-gram Jaccard join against all pairs, and its parts against their claims."""

import random
from collections import Counter

import numpy as np
import pytest

from gridsieve.llm import jaccard
from gridsieve.llm.shingles import shingle_sets, set_digest


def shingles(text):
    words = "".join(c.lower() if c.isascii() else c for c in text or "").encode().split()
    return {tuple(words[i : i + 5]) for i in range(len(words) - 4)} if len(words) >= 5 else {tuple(words)} if words else set()


def brute(rows):
    sets = {i: shingles(t) for i, t in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    inverted = {}
    for i, s in sets.items():
        near = Counter(j for x in s for j in inverted.get(x, ()))
        for j, n in near.items():
            if 100 * n >= 80 * (len(s) + len(sets[j]) - n):
                a, b = sorted((find(i), find(j)))
                root[b] = a
        for x in s:
            inverted.setdefault(x, []).append(i)
    return {i: (len(s), find(i)) for i, s in sets.items()}


def edited(rnd, words, share):
    return [rnd.choice("abcdefgh") + str(rnd.randint(0, 99)) if rnd.random() < share else w for w in words]


@pytest.fixture(scope="module")
def docs(spark):
    rnd = random.Random(4)
    passage = [f"p{i}" for i in range(60)]
    texts = ["", None, "  \n", "One two", "one TWO", "one two three", "a b c d e", "A b c d e", "a b c d e f", "É b c d e", "é b c d e"]
    for size in (9, 12, 25, 60, 150, 700, 4000):
        base = [f"w{rnd.randint(0, 10**6)}" for _ in range(size)]
        texts += [" ".join(edited(rnd, base, x)) for x in (0, 0, 0.005, 0.01, 0.02, 0.03, 0.04, 0.05) for _ in range(2)]
        texts += [" ".join(base[: int(size * x)]) for x in (0.75, 0.8, 0.85, 0.9)]
    for k in range(1, 40):  # a chain of steps, and a passage that many share
        texts.append(" ".join(f"c{i}" for i in range(4 * k, 4 * k + 60)))
        texts.append(" ".join(passage + [f"o{k}x{i}" for i in range(rnd.randint(5, 60))]))
    return spark.createDataFrame([(i, t, 5) for i, t in enumerate(texts)], "doc_id long, text string, node int")


def test_components(spark, docs, sf_dir):
    for rows in (docs, spark.read.parquet(f"{sf_dir}/documents.parquet")):
        got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.similar_components(rows).collect()}
        assert got == brute([(r["doc_id"], r["text"]) for r in rows.orderBy("doc_id").collect()])


@pytest.mark.parametrize("changes", [{"BLOCK": 3}, {"BLOCK_SHINGLES": 200}, {"BLOCK": 5, "TEXTS_SAMPLED": 1, "FREQUENT": 4, "SHARE": 3}])
def test_small_blocks(docs, monkeypatch, changes):
    """Buckets in blocks of a few members, or of few shingles, and frequent segments in shares give the same components."""
    want = brute([(r["doc_id"], r["text"]) for r in docs.collect()])
    for name, value in changes.items():
        monkeypatch.setattr(jaccard, name, value)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.similar_components(docs).collect()}
    assert got == want


def test_links_of_a_large_group(spark, monkeypatch):
    """One group of 2,000 near copies in blocks of 64: a member of a bucket brings a link at most, and components are right."""
    rnd = random.Random(8)
    base = [f"w{i}" for i in range(60)]
    texts = [" ".join(base[:k] + [f"x{rnd.randint(0, 9999)}"] + base[k + 1 :]) for k in (rnd.randint(0, 59) for _ in range(2000))]
    far = [" ".join(base[:40] + [f"y{i}x{j}" for j in range(25)]) for i in range(150)]
    rows = spark.createDataFrame(list(enumerate(texts + far)), "doc_id long, text string")
    monkeypatch.setattr(jaccard, "BLOCK", 64)
    counts, members, linked, node_roots = [], [], jaccard.linked, jaccard.node_roots

    def with_members(stars, *args):
        members.append(stars.count())
        return node_roots(stars, *args)

    monkeypatch.setattr(jaccard, "node_roots", with_members)

    def counted(*args):
        out = linked(*args).cache()
        counts.append(out.count())
        return out

    monkeypatch.setattr(jaccard, "linked", counted)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.similar_components(rows).collect()}
    assert got == brute(list(enumerate(texts + far)))
    assert len(counts) == 2 and counts[0] <= members[0] <= 16 * len(got) and counts[1] <= len(got)  # a text is in at most as many buckets as it has segments


@pytest.mark.parametrize("tolerant", [False, True])
def test_similar_sets_share_a_key(tolerant):
    draw = np.random.default_rng(5)
    for size in (1, 2, 4, 5, 9, 13, 40, 200, 900):
        for _ in range(30):
            a = np.unique(draw.integers(0, 1 << 63, size, dtype=np.uint64))
            drop = draw.integers(0, size // 4 + 1)
            b = np.unique(np.concatenate([a[draw.permutation(len(a))[drop:]], draw.integers(0, 1 << 63, draw.integers(0, size // 4 + 1), dtype=np.uint64)]))
            inter = len(np.intersect1d(a, b))
            if len(b) and jaccard.similar(len(a), len(b), inter):
                plans = {k: jaccard.layout(k, 10**9 if tolerant else 0, 0.3) for k in range(40)}
                assert not tolerant or size < 9 or any(p.tolerant for p in plans.values())
                assert set(jaccard.index_keys(a, plans)) & set(jaccard.index_keys(b, plans))
                bits = jaccard.sketches([a, b])
                assert np.bitwise_count(bits[0] ^ bits[1]).sum() <= len(a) + len(b) - 2 * inter


def test_empty_and_repeated_rows(docs):
    assert jaccard.similar_components(docs.where("false")).count() == 0
    twice = jaccard.similar_components(docs.limit(20).union(docs.limit(20)))
    assert twice.count() == 40
    kept = jaccard.one_of_each(docs)
    assert kept.columns == docs.columns and kept.count() == jaccard.similar_components(docs).select("component_id").distinct().count()


def test_digest_ignores_order():
    a, b = shingle_sets([b"a b c d e f", b"A B c d e f a b c d e"])
    assert len(a) == 2 and len(b) == 6 and set_digest(a) != set_digest(b)
