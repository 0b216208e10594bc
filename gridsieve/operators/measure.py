"""Measures of cost and accuracy. Each returns a DataFrame of few rows, or a column."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .filter import META_BITS

PIECE_BITS = 192


def fpr(answers: DataFrame, *by: str) -> DataFrame:
    """answers(maybe, truth): queries, empty ones, false positives and negatives, and the rate over the empty."""
    false = F.col("maybe") & ~F.col("truth")
    rows = answers.groupBy(*by).agg(
        F.count(F.lit(1)).alias("queries"),
        F.count_if(~F.col("truth")).alias("empty"),
        F.count_if(false).alias("false_positives"),
        F.count_if(F.col("truth") & ~F.col("maybe")).alias("false_negatives"),
    )
    return rows.withColumn("fpr", F.round(F.col("false_positives") / F.nullif(F.col("empty"), F.lit(0)), 9))


def fpr_of(answers: DataFrame, maybe: list[str], *by: str) -> DataFrame:
    """``fpr`` of several filters' answers to the same queries, counted in one pass: its columns, and nth, the filter's place in the list."""
    wrong = [F.struct(F.lit(i).alias("nth"), F.count_if(F.col(m) & ~F.col("truth")).alias("false_positives"), F.count_if(F.col("truth") & ~F.col(m)).alias("false_negatives")) for i, m in enumerate(maybe)]
    rows = answers.groupBy(*by).agg(F.count(F.lit(1)).alias("queries"), F.count_if(~F.col("truth")).alias("empty"), F.array(*wrong).alias("_wrong"))
    rows = rows.select(*by, "queries", "empty", F.inline("_wrong")).select("nth", *by, "queries", "empty", "false_positives", "false_negatives")
    return rows.withColumn("fpr", F.round(F.col("false_positives") / F.nullif(F.col("empty"), F.lit(0)), 9))


def wilson(hits: Column, total: Column, z: float = 1.96) -> tuple[Column, Column]:
    """Lower and upper bound of a rate; not a number where nothing was counted, as SQL's division of doubles has it."""
    none, total = total == 0, F.nullif(total, F.lit(0))
    p = hits / total
    middle = (p + z * z / (2 * total)) / (1 + z * z / total)
    half = z / (1 + z * z / total) * F.sqrt(p * (1 - p) / total + z * z / (4 * total * total))
    return tuple(F.when(none, F.lit(math.nan)).otherwise(x) for x in (middle - half, middle + half))


def golomb_bits(ones: DataFrame, grid: int, beta: int, m: int | None = None) -> DataFrame:
    """filter_id, seg, ones, nbits of the Golomb code by formula."""
    m = m or grid
    width = grid * beta
    b = max(0, math.ceil(math.log2(m)))
    short = (1 << b) - m
    seg = F.floor(F.col("pos") / width).cast("long")
    rows = ones.withColumn("seg", seg).withColumn("local", F.col("pos") - F.col("seg") * width)
    d = F.col("local") - F.coalesce(F.lag("local").over(Window.partitionBy("filter_id", "seg").orderBy("local")), F.lit(0))
    rows = rows.withColumn("d", d)
    tail = F.when(F.col("d") % m < short, b - 1).otherwise(b) if short else F.lit(b)
    return rows.groupBy("filter_id", "seg").agg(F.count(F.lit(1)).alias("ones"), F.sum(F.expr(f"d div {m}") + 1 + tail).cast("long").alias("nbits"))


def elias_fano_bits(ones: DataFrame, grid: int, beta: int) -> DataFrame:
    """filter_id, seg, ones, nbits of the Elias-Fano code by formula."""
    low = int(math.floor(math.log2(grid)))
    buckets = -(-grid * beta >> low)
    rows = ones.groupBy("filter_id", F.floor(F.col("pos") / (grid * beta)).cast("long").alias("seg")).agg(F.count(F.lit(1)).alias("ones"))
    return rows.withColumn("nbits", F.col("ones") * (low + 1) + buckets)


def space(code_bits: DataFrame, pieces: DataFrame) -> DataFrame:
    """filter_id, n, bits per key of model, code and segment metadata, and together."""
    code = code_bits.groupBy("filter_id").agg(F.sum("nbits").alias("_code"), F.count(F.lit(1)).alias("_segments"))
    model = pieces.groupBy("filter_id").agg(F.max("n").alias("n"), (F.count(F.lit(1)) * PIECE_BITS + 64).alias("_model"))
    share = lambda c: F.round(c / F.col("n"), 6)
    rows = code.join(model, "filter_id")
    return rows.select("filter_id", "n", share(F.col("_model")).alias("model_bpk"), share(F.col("_code")).alias("code_bpk"), share(F.col("_segments") * META_BITS).alias("meta_bpk"), share(F.col("_model") + F.col("_code") + F.col("_segments") * META_BITS).alias("bpk"))


def analytic(grid: int, beta: int = 100, meta_bits: int = META_BITS, keys_per_piece: int = 1000) -> dict[str, float]:
    """Predicted rate and bits per key; occupancy is the rate when keys share cells."""
    return {"fpr": 1 / grid, "occupancy": 1 - math.exp(-1 / grid), "bpk": 2 + math.log2(grid) + meta_bits / beta + PIECE_BITS / keys_per_piece}


def range_lower_bound(width: int, rate: float) -> float:
    """Bits per key that any filter for ranges of this width needs against chosen queries."""
    return max(0.0, math.log2(max(1, width)) + math.log2(1 / rate))


def point_lower_bound(rate: float) -> float:
    return math.log2(1 / rate)


def pareto(points: DataFrame, *by: str) -> DataFrame:
    """points(filter, bpk, fpr) that no other of the same group beats in both."""
    other = points.select(*[F.col(c).alias(f"_{c}") for c in (*by, "bpk", "fpr")])
    same = F.lit(True)
    for c in by:
        same = same & (F.col(c) == F.col(f"_{c}"))
    better = same & (F.col("_bpk") <= F.col("bpk")) & (F.col("_fpr") <= F.col("fpr")) & ((F.col("_bpk") < F.col("bpk")) | (F.col("_fpr") < F.col("fpr")))
    return points.join(F.broadcast(other), better, "left_anti")  # tables of results: tens of rows




def key_gap(queries: DataFrame, keys: DataFrame) -> DataFrame:
    """queries(filter_id, p, q) with gap: the distance to the nearest key, 0 inside."""
    from ..functions.asof import asof, neighbours

    table = neighbours(keys.select("filter_id", F.col("k").alias("_k")), "_k", None, "_next")
    first = keys.groupBy("filter_id").agg(F.min("k").alias("_first"))
    rows = asof(queries, table, "q", "_k", ["_next"]).join(first, "filter_id")
    below = F.when(F.col("_k") >= F.col("p"), 0).otherwise(F.col("p") - F.col("_k"))
    above = F.coalesce("_next", F.when(F.col("_k").isNull(), F.col("_first"))) - F.col("q")
    return rows.select(*queries.columns, F.least(F.coalesce(below, above), F.coalesce(above, below)).alias("gap"))


def boundary_ones(placed: DataFrame, ones: DataFrame, width: int) -> DataFrame:
    """The ones of the one or two boundary segments of each query(filter_id, qid, a, b)."""
    seg = lambda c: F.floor(F.col(c) / F.lit(width)).cast("long")
    rows = placed.select("filter_id", "qid", "a", "b", F.explode(F.array_distinct(F.array(seg("a"), seg("b")))).alias("seg"))
    return rows.join(ones.select("filter_id", "pos", seg("pos").alias("seg")), ["filter_id", "seg"])


def golomb_work(placed: DataFrame, ones: DataFrame, width: int) -> DataFrame:
    """Segments opened, and codes read until the first one beyond b: a hardware-free measure of latency."""
    rows = boundary_ones(placed, ones, width).groupBy("filter_id", "qid", "seg").agg(F.count_if(F.col("pos") <= F.col("b")).alias("_in"), F.max((F.col("pos") > F.col("b")).cast("int")).alias("_more"))
    return rows.agg(F.count(F.lit(1)).alias("segments"), F.coalesce(F.sum(F.col("_in") + F.col("_more")), F.lit(0)).alias("codes"))


def elias_fano_work(placed: DataFrame, ones: DataFrame, width: int, grid: int) -> DataFrame:
    """Low parts read (only where the high part equals an end's), and high parts passed."""
    low = 1 << (grid.bit_length() - 1)
    high = lambda c: F.floor(F.col(c) / low)
    rows = boundary_ones(placed, ones, width)
    return rows.agg(F.count_if((high("pos") == high("a")) | (high("pos") == high("b"))).alias("lows"), F.count(F.lit(1)).alias("highs"))
