"""Each stage of the pipeline on its own input, and the whole."""

from collections import Counter

import corpus_pipeline
from gridsieve.llm import secrets, toxicity

from .test_jaccard import brute
from .test_native import spans_of


def test_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf_dir)
        if name != "packing":
            assert out.columns == columns
            out = corpus_pipeline.stored(out, name)
        before, after = docs.collect(), out.collect()
        if name == "toxicity":
            bad = {r["doc_id"] for r in toxicity.toxicity(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")).where("predicted = 1").collect()}
            assert bad and {r["doc_id"] for r in after} == {r["doc_id"] for r in before} - bad
        elif name == "near_duplicates":
            groups = brute([(r["doc_id"], r["text"]) for r in before])
            assert sorted(r["doc_id"] for r in after) == sorted(i for i, (_, c) in groups.items() if i == c)
        elif name == "secrets":
            texts = {r["doc_id"]: r["text"] for r in before}
            assert len(after) == len(before) and all((r["text"] == texts[r["doc_id"]]) == (spans_of(texts[r["doc_id"]]) == "") for r in after)
            assert all(r["n_chars"] == len(r["text"]) for r in after)
        elif name == "mixing":
            words = sum(len(r["text"].split()) for r in before)
            assert abs(sum(len(r["text"].split()) for r in after) - 1.5 * words) < 0.01 * words
        else:
            used = Counter()
            for r in after:
                used[r["sequence_id"]] += r["length"]
            assert max(used.values()) <= 4096
        docs = out


def test_run(spark, sf_dir):
    assert corpus_pipeline.run(spark, sf_dir).count() > 0
    assert secrets.RULES


def test_near_copies_without_ids_and_repeated(spark, sf_dir):
    """Stage 2 keeps one row of each component: also without ids, with repeated rows and ids that hold several texts."""
    words = lambda k, n=40: " ".join(f"w{k}x{i}" for i in range(n))
    rows = [
        (None, words(1), "a"), (None, words(2), "b"), (None, words(2), "c"), (None, words(3) + " end", "d"), (None, words(3), "e"),
        (None, words(4), "f"), (7, words(4) + " end", "g"), (8, words(5), "h"), (8, words(5), "i"), (8, words(5), "i"), (9, words(6), "j"), (9, words(7), "k"),
        (None, "", "l"), (None, None, "m"), (10, " ", "n"), (11, None, "o"), (11, None, "o"), (12, words(8), "p"), (13, words(8), "q"), (13, words(8), "q"),
    ]
    docs = spark.createDataFrame(rows, "doc_id long, text string, note string")
    got = corpus_pipeline.without_near_copies(spark, docs, sf_dir).collect()
    notes = Counter(r["note"] for r in got)
    assert set(notes.values()) == {1} and {tuple(r) for r in got} <= set(rows)
    for group, kept in (("a", 1), ("bc", 1), ("de", 1), ("fg", 1), ("hi", 1), ("j", 1), ("k", 1), ("l", 1), ("m", 1), ("n", 1), ("o", 1), ("pq", 1)):
        assert sum(notes[c] for c in group) == kept, group
    assert "g" in notes and "p" in notes
    again = corpus_pipeline.without_near_copies(spark, docs.orderBy(docs["note"].desc()).repartition(3), sf_dir).collect()
    assert sorted(map(tuple, got), key=str) == sorted(map(tuple, again), key=str)
