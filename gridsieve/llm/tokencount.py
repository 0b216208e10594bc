"""Token counts of whole texts, as the ``tokenizers`` library gives them for a byte-level BPE file.

Batched pre-tokens are held as ragged numpy arrays; each round merges every sequence's lowest-rank
pair at once; the surviving symbols are counted. See ``bpe``.

Cases: null text is empty and has no tokens; special strings inside a text are one token each (the
library's default); very long texts are whole; equal rows are counted alike; an empty table gives no
rows; further columns of the input are ignored.
"""

from __future__ import annotations

import functools

from gridsieve import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import Encoder, in_batches
from .common import table, text_of

VOCABULARY = "byte_bpe_50k.json"
# Fixed value: the pre-token pattern of the vocabulary file's kind, white space as the Unicode property.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"


@functools.cache
def encoder(path: str) -> Encoder:
    return Encoder(path, pattern=PATTERN)


def token_counts(docs: DataFrame, path: str | None = None, limit: int = 1024) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit."""
    path = path or _tokenizer_assets.path(VOCABULARY)

    def count(batches):
        e = encoder(path)
        for batch in batches:
            texts = batch.column("text").to_pylist()
            n = [int(x) for a, b in in_batches(texts) for x in e.count(texts[a:b])]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("n_bytes"), pa.array(n, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    rows = docs.select("doc_id", text_of().alias("text")).withColumn("n_bytes", F.octet_length("text").cast("long"))
    out = rows.mapInArrow(count, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, n_bytes long, n_tokens long")
    return out.withColumn("over_limit", F.col("n_tokens") > limit)


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"))
