"""Queries of the corpus operators and their SQL, for ``__spark_entry__``."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import fingerprints, jaccard, mixing, packing, repeats, secrets, tokencount, toxicity, vectors, warc


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_secrets": secrets.op1_secrets,
        "op2_warc": warc.op2_warc,
        "op3_repeats": repeats.op3_repeats,
        "op4_toxicity": toxicity.op4_toxicity,
        "op5_token_counts": tokencount.op5_token_counts,
        "op6_jaccard": jaccard.op6_jaccard,
        "op7_vectors": vectors.op7_vectors,
        "op8_mixing": mixing.op8_mixing,
        "op9_fingerprints": fingerprints.op9_fingerprints,
        "op10_packing": packing.op10_packing,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_secrets": secrets.ORACLE, "op2_warc": warc.ORACLE, "op6_jaccard": jaccard.ORACLE, "op7_vectors": vectors.ORACLE, "op8_mixing": mixing.ORACLE}
