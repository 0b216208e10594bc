"""Toxicity: held-out accuracy, the kernel against its definition, odd texts."""

import zlib
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridsieve.llm import toxicity


@pytest.fixture(scope="module")
def model():
    import pyarrow.parquet as pq

    at = "/root/testdata/sf0.1"
    texts = dict(zip(*(pq.read_table(f"{at}/documents.parquet").column(c).to_pylist() for c in ("doc_id", "text"))))
    labels = list(zip(*(pq.read_table(f"{at}/labels.parquet").column(c).to_pylist() for c in ("doc_id", "toxic"))))
    held = [(texts[i], y) for i, y in labels if zlib.crc32(str(i).encode()) % 5 == 0]
    used = [(texts[i], y) for i, y in labels if zlib.crc32(str(i).encode()) % 5]
    return toxicity.train([t.encode() for t, _ in used], np.array([y for _, y in used])), held


def test_held_out(model):
    fitted, held = model
    y = np.array([y for _, y in held])
    s = fitted.score([t.encode() for t, _ in held])
    rank = np.argsort(np.argsort(s)) + 1
    area = (rank[y == 1].sum() - y.sum() * (y.sum() + 1) / 2) / (y.sum() * (len(y) - y.sum()))
    assert area > 0.93 and ((s >= 0.5) == y).mean() > 0.95


def test_gaps_are_tolerated(model):
    fitted, held = model
    clean = next(t for t, y in held if not y and 200 < len(t) < 400 and "The" in t)
    plain, *odd = fitted.score([f"{clean} {x}".encode() for x in ("and this", "s t u p i d idiot", "id-iot and mo-ron", "STUPID.. scum!")])
    assert plain < 0.5 and min(odd) > 0.5


def test_kernel(model):
    words = [b"idiot", b"idxiot", b"the", b"of"]
    raw = np.frombuffer(b" ".join(words), np.uint8)
    size = np.array([len(w) for w in words])
    start = np.cumsum(size + 1) - size - 1
    w, code, x = toxicity.features(raw, start, start + size)
    for n, word in enumerate(words[:3]):
        c = toxicity.CLASS[np.frombuffer(word, np.uint8)]
        want = [(int(c[i]) << 10 | int(c[j]) << 5 | int(c[k]), toxicity.DECAY ** (k - i - 2)) for i, j, k in combinations(range(len(c)), 3) if k - i < toxicity.SPAN]
        norm = sum(v * v for _, v in want) ** 0.5
        assert sorted(zip(code[w == n].tolist(), np.round(x[w == n], 9).tolist())) == sorted((a, round(v / norm, 9)) for a, v in want)


def test_queries(spark, sf_dir):
    rows = [(i, t, 3.0) for i, t in enumerate(["", None, " . ", "x" * 40000, "stupid idiot", "stupid idiot", "é😀"])]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score double")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    got = toxicity.toxicity(docs, none).collect()
    assert len(got) == 7 and all(r["score"] == 0 and r["predicted"] == 0 for r in got)
    every = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    flipped = labels.withColumn("toxic", F.when(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    one, two = ({r["doc_id"]: tuple(r) for r in toxicity.toxicity(every.union(docs.select(F.col("doc_id") + 10**6, "text")), x).collect()} for x in (labels, flipped))
    assert one == two  # held-out labels are never read
    assert one[10**6][2] == one[10**6 + 1][2] and one[10**6 + 4][2] == one[10**6 + 5][2]
    assert all(r[1] == (zlib.crc32(str(i).encode()) % 5 == 0) and r[3] == (r[2] >= 0.5) and 0 <= r[2] <= 1 for i, r in one.items())
    assert toxicity.toxicity(docs.where("false"), labels).count() == 0
