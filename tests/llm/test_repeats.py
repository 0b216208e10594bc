"""Repeated byte strings against a dictionary of all windows."""

import hashlib
import random

import numpy as np
import pytest

from gridsieve.llm import repeats


def brute(rows, window=100):
    first, texts = {}, {}
    for i, t in sorted(rows):
        b = texts[i] = (t or "").encode()
        for s in range(len(b) - window + 1):
            first.setdefault(b[s : s + window], (i, s))
    out = {}
    for i, b in texts.items():
        gone = np.zeros(len(b), bool)
        for s in range(len(b) - window + 1):
            if first[b[s : s + window]] != (i, s):
                gone[s : s + window] = True
        runs = int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum()) if len(b) else 0
        out[i] = (len(b), int(gone.sum()), runs, hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~gone])).hexdigest())
    return out


@pytest.fixture(scope="module")
def docs(spark):
    rnd = random.Random(7)
    word = lambda: "".join(rnd.choice("abcdé") for _ in range(rnd.randint(1, 9)))
    text = lambda n: " ".join(word() for _ in range(n))
    base, passage = text(300), text(40)
    texts = ["", None, "x" * 99, "x" * 100, "x" * 101, "x" * 5000, base, base, base[:150] + "Q" + base[151:400] + "Z" + base[401:], "Der " * 300, "ab" * 400, base[50:149], base[50:150], base[49:152]]
    for _ in range(60):
        texts.append(text(rnd.randint(1, 30)) + passage[rnd.randint(0, 40) : len(passage) - rnd.randint(0, 40)] + text(rnd.randint(1, 30)))
    return spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, start int")


def test_removed(spark, docs, sf_dir, monkeypatch):
    for rows, blocks, share in ((docs, 256, 20_000), (docs, 4, 20_000), (docs, 1, 2), (spark.read.parquet(f"{sf_dir}/documents.parquet"), 256, 20_000)):
        monkeypatch.setattr(repeats, "BLOCKS", blocks)
        monkeypatch.setattr(repeats, "SHARE", share)
        got = {r["doc_id"]: tuple(r)[1:] for r in repeats.without_repeats(rows).collect()}
        assert got == brute([(r["doc_id"], r["text"]) for r in rows.collect()])


def test_frequent_grams_are_dealt(spark, docs, monkeypatch):
    """Every gram that occurs in three sampled anchors is dealt over shares; with one row a share also equal blocks of copies must meet."""
    for name, value in (("SAMPLED", 1), ("FREQUENT", 3), ("SHARE", 1)):
        monkeypatch.setattr(repeats, name, value)
    assert len(repeats.frequent_grams(docs)) > 5
    got = {r["doc_id"]: tuple(r)[1:] for r in repeats.without_repeats(docs).collect()}
    assert got == brute([(r["doc_id"], r["text"]) for r in docs.collect()])


def test_rows_of_a_group_stay_linear(spark):
    """A short passage in many surroundings: blocks differ, no core is shared, no window is looked at."""
    rnd = random.Random(3)
    line = "this same line of sixty odd bytes stands in each of the texts"
    fill = lambda: "".join(rnd.choices("abcdefgh ", k=120))
    rows = spark.createDataFrame([(i, fill() + line + fill()) for i in range(600)], "doc_id long, text string")
    blocks = repeats.first_digits(rows).where("blocks > 0").cache()
    cores = repeats.cut(rows, blocks, True).cache()
    assert blocks.where("blocks > 256").count() > 500 and cores.count() <= 5 * blocks.count()
    assert cores.groupBy("key", "key2").count().where("count > 1").count() == 0


def test_ids(spark):
    """Null ids are documents by their texts, before all others; one id may hold several texts."""
    rnd = random.Random(5)
    text = lambda n: "".join(rnd.choices("abcdefgh ", k=n))
    shared, own = text(150), [f"{i}{text(198)}{i}" for i in range(4)]
    rows = [(None, own[0] + shared), (None, own[0] + shared), (3, own[1] + shared), (3, own[2] + shared + own[3]), (-9, shared), (4, own[1][:120] + own[2])]
    got = repeats.without_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], []).append((r["n_bytes"], r["n_removed"]))
    assert sorted(by[None]) == [(350, 0), (350, 0)] and sorted(by[3]) == [(350, 150), (550, 150)] and by[-9] == [(150, 150)]
    assert by[4] == [(320, 320)]


def test_cases(spark, docs):
    assert repeats.without_repeats(docs.where("false")).count() == 0
    some = docs.where("doc_id in (6, 8)")
    once = {r["doc_id"]: tuple(r) for r in repeats.without_repeats(some, keep_bytes=True).collect()}
    twice = repeats.without_repeats(some.union(some), keep_bytes=True).collect()
    assert len(twice) == 4 and {tuple(r) for r in twice} == set(once.values())
    assert once[6][2] == 0 and once[8][2] > 0


def test_pieces_of_long_texts():
    """Each window of a text lies in one of its pieces, at its place."""
    import pyarrow as pa

    texts = ["a" * 500, "", "".join(map(chr, range(33, 120))) * 40, "é" * 130, "b" * 401, "c" * 400, "d" * 499]
    seen = []
    for a, raw, bounds, at in repeats.slices(pa.RecordBatch.from_pydict({"text": texts}), 400):
        assert len(raw) <= 400 and (at == 0 or len(bounds) == 2)
        for k in range(len(bounds) - 1):
            b = raw[bounds[k] : bounds[k + 1]].tobytes()
            assert texts[a + k].encode()[at : at + len(b)] == b
            seen += [(a + k, at + i) for i in range(len(b) - 99)]
    assert sorted(seen) == [(i, s) for i, t in enumerate(texts) for s in range(len(t.encode()) - 99)]


def test_text_above_16_mib(spark):
    """Repeats that lie behind 2^24 bytes of a text, within it and from it to another document."""
    draw = np.random.default_rng(5)
    long = draw.integers(97, 123, (1 << 24) + 300_000, dtype=np.uint8)
    a, b = (1 << 24) + 1_000, (1 << 24) + 200_000
    long[b : b + 5_000] = long[a : a + 5_000]
    long[b + 5_000] = long[a + 5_000] ^ 1
    long[b - 1] = long[a - 1] ^ 1
    long = long.tobytes()
    other = b"A" * 50 + long[b + 20_000 : b + 23_000] + b"B" * 50
    rows = spark.createDataFrame([(1, long.decode()), (2, other.decode())], "doc_id long, text string")
    got = {r["doc_id"]: tuple(r)[1:] for r in repeats.without_repeats(rows).collect()}
    kept = long[:b] + long[b + 5_000 :]
    assert got == {1: (len(long), 5_000, 1, hashlib.sha256(kept).hexdigest()), 2: (3_100, 3_000, 1, hashlib.sha256(b"A" * 50 + b"B" * 50).hexdigest())}
