"""Token counts and packing against the tokenizers library and brute force."""

import random
import zlib
from itertools import combinations

import numpy as np
from gridsieve import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from gridsieve.llm import packing, tokencount

ODD = [
    "", None, " ", "  a", "a  ", "\n\n a\n b \t", "don't 'sa  it's' '' 's", "x<|endoftext|>y <|endoftext|>", "é😀  Ａ　b c", "aaaaaaaaaaaa " * 50, "ΑΣ ΣΑΣ İ",
    "\x1c\x1d a\x85b", "x" * 30000, "<|startoftext|> Hi 123 4.5!! 'll", "é ñ", "12345 67", "the " * 9000, "the " * 9000,
]


@pytest.fixture(scope="module")
def docs(spark, sf_dir):
    rnd = random.Random(1)
    odd = ODD + ["".join(rnd.choice("ab '\n\tst1é!?<|") for _ in range(rnd.randint(0, 40))) for _ in range(500)]
    made = spark.createDataFrame([(10**6 + i, t, "clash", i) for i, t in enumerate(odd)], "doc_id long, text string, length string, piece long")
    return made.unionByName(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), allowMissingColumns=True)


def ids(docs, name):
    rows = docs.select("doc_id", "text").collect()
    found = Tokenizer.from_file(_tokenizer_assets.path(name)).encode_batch([r["text"] or "" for r in rows], add_special_tokens=False)
    return {r["doc_id"]: (r["text"] or "", x.ids) for r, x in zip(rows, found)}


def test_counts(docs):
    want = ids(docs, tokencount.VOCABULARY)
    got = tokencount.token_counts(docs).collect()
    assert len(got) == len(want)
    for r in got:
        t, x = want[r["doc_id"]]
        assert (r["n_bytes"], r["n_tokens"], r["over_limit"]) == (len(t.encode()), len(x), len(x) > 1024)


def test_words_survive_a_full_store(docs):
    texts = [t or "" for t in ODD]
    small = tokencount.Encoder(_tokenizer_assets.path(tokencount.VOCABULARY), pattern=tokencount.PATTERN, most_words=20)
    assert [small.count([t])[0] for t in texts] == list(tokencount.encoder(_tokenizer_assets.path(tokencount.VOCABULARY)).count(texts))


def test_packing(docs):
    want = ids(docs, packing.VOCABULARY)
    rows = packing.pack_documents(docs).toPandas()
    for k, g in rows.sort_values("piece").groupby("doc_id"):
        x = np.array([*want[k][1], packing.END_ID], "<u4")
        assert list(g["start"]) == list(range(0, len(x), 4096)) and g["length"].sum() == len(x)
        assert all(zlib.crc32(x[s : s + n].tobytes()) == c for s, n, c in zip(g["start"], g["length"], g["ids_crc32"]))
    assert rows["doc_id"].nunique() == len(want)
    for _, g in rows.sort_values("offset").groupby("sequence_id"):
        assert list(g["offset"]) == list(np.cumsum([0, *g["length"][:-1]])) and g["length"].sum() <= 4096
    assert rows["sequence_id"].nunique() <= 1.02 * -(-rows["length"].sum() // 4096) + 1


def test_empty(docs):
    assert packing.pack_documents(docs.where("false")).count() == 0
    assert tokencount.token_counts(docs.where("false")).count() == 0


def fewest(items, capacity):
    """Fewest bins by trying all subsets that hold the first item."""
    if not items:
        return 0
    first, rest, best = items[0], items[1:], len(items)
    for k in range(len(rest) + 1):
        for some in combinations(range(len(rest)), k):
            if first + sum(rest[i] for i in some) <= capacity:
                best = min(best, 1 + fewest([x for i, x in enumerate(rest) if i not in some], capacity))
    return best


def test_reduction_loses_nothing():
    rnd = random.Random(3)
    for _ in range(150):
        items = [rnd.randint(1, 12) for _ in range(rnd.randint(1, 7))]
        counts = {x: items.count(x) for x in items}
        fixed, kept = packing.reduce_by_dominance(counts, 12)
        left = [x for x, n in kept.items() for _ in range(n)]
        assert sum(b.count for b in fixed) + fewest(left, 12) == fewest(items, 12)
        plan = packing.plan_sequences(counts, 12)
        assert plan.sequences >= fewest(items, 12)
