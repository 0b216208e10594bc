"""Monotone models of a key set's distribution: ranks, splines and their variants, and evaluation.

A model is a table of pieces: filter_id, piece, x0, x1 (neighbouring knots), c0, c1 (their 0-based
ranks) and n. A piece is the line between its knots.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.asof import asof, range_number, splitters

PIECE = ["piece", "x0", "x1", "c0", "c1", "n"]


def rank_keys(keys: DataFrame, method: str = "window", buckets: int = 64) -> DataFrame:
    """filter_id, k, rk (0-based), n. ``bucketed`` never puts a filter into one task: counts by key range give offsets."""
    each = Window.partitionBy("filter_id")
    if method == "window":
        return keys.select("filter_id", "k", (F.row_number().over(each.orderBy("k")) - 1).cast("long").alias("rk"), F.count(F.lit(1)).over(each).alias("n"))
    cuts = splitters(keys, "k", max(1, keys.count() // buckets))
    rows = keys.select("filter_id", "k").withColumn("_range", range_number(F.col("k"), cuts))
    counts = rows.groupBy("filter_id", "_range").agg(F.count(F.lit(1)).alias("_m"))
    before = each.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select("filter_id", "_range", F.coalesce(F.sum("_m").over(before), F.lit(0)).alias("_offset"), F.sum("_m").over(each).alias("n"))
    within = F.row_number().over(Window.partitionBy("filter_id", "_range").orderBy("k")) - 1
    return rows.withColumn("_nth", within).join(counts, ["filter_id", "_range"]).select("filter_id", "k", (F.col("_offset") + F.col("_nth")).cast("long").alias("rk"), "n")


def between_knots(knots: DataFrame) -> DataFrame:
    """Pieces from knots(filter_id, x, c, n); a lone knot is a piece without length."""
    order = Window.partitionBy("filter_id").orderBy("c", "x")
    rows = knots.select("filter_id", "n", F.col("x").alias("x0"), F.col("c").alias("c0"), F.lead("x").over(order).alias("x1"), F.lead("c").over(order).alias("c1"), (F.row_number().over(order) - 1).cast("long").alias("piece"))
    rows = rows.where("x1 is not null or piece = 0")
    return rows.select("filter_id", "piece", "x0", F.coalesce("x1", "x0").alias("x1"), "c0", F.coalesce("c1", "c0").alias("c1"), "n")


def fit_spline(ranked: DataFrame, keys_per_piece: int | None = 1000) -> DataFrame:
    """Every keys_per_piece-th key is a knot, and the last one; None draws one line from first to last."""
    inner = F.lit(False) if keys_per_piece is None else F.col("rk") % keys_per_piece == 0
    knots = ranked.where(inner | (F.col("rk") == 0) | (F.col("rk") == F.col("n") - 1)).select("filter_id", F.col("k").alias("x0"), F.col("rk").alias("c0"), "n")
    # A knot's rank names the next one, so pieces are an equality join: no window holds the knots of a filter.
    following = F.col("n") - 1 if keys_per_piece is None else F.least(F.col("c0") + keys_per_piece, F.col("n") - 1)
    number = F.lit(0) if keys_per_piece is None else F.expr(f"c0 div {keys_per_piece}")
    first = knots.where((F.col("c0") < F.col("n") - 1) | (F.col("n") == 1)).withColumn("c1", following).withColumn("piece", number.cast("long"))
    second = knots.select("filter_id", F.col("x0").alias("x1"), F.col("c0").alias("c1"))
    return first.join(second, ["filter_id", "c1"]).select("filter_id", "piece", "x0", "x1", "c0", "c1", "n")


def sweep_pieces(ranked: DataFrame, sizes: list[int]) -> DataFrame:
    """Pieces for several sizes at once; filter_id gets the size as a suffix."""
    spark = ranked.sparkSession
    params = spark.createDataFrame([(s,) for s in sizes], "s long")
    rows = ranked.crossJoin(F.broadcast(params))  # a handful of parameters
    knots = rows.where((F.col("rk") % F.col("s") == 0) | (F.col("rk") == F.col("n") - 1))
    return between_knots(knots.select(F.concat_ws("/", "filter_id", F.col("s").cast("string")).alias("filter_id"), F.col("k").alias("x"), F.col("rk").alias("c"), "n"))


def fit_sampled(keys: DataFrame, every: int, hashed: str) -> DataFrame:
    """Knots from the keys whose hash (SQL text over k) is divisible by ``every``; their ranks are scaled sample
    ranks, never falling, and both ends are exact."""
    each = Window.partitionBy("filter_id")
    rows = keys.select("filter_id", "k", F.count(F.lit(1)).over(each).alias("n"), F.min("k").over(each).alias("_lo"), F.max("k").over(each).alias("_hi"))
    some = rows.where((F.expr(hashed) % every == 0) & (F.col("k") > F.col("_lo")) & (F.col("k") < F.col("_hi")))
    order = Window.partitionBy("filter_id").orderBy("k")
    some = some.select("filter_id", F.col("k").alias("x"), F.least(F.row_number().over(order) * every, F.col("n") - 1).cast("long").alias("c"), "n")
    ends = keys.groupBy("filter_id").agg(F.min("k").alias("lo"), F.max("k").alias("hi"), F.count(F.lit(1)).alias("n"))
    ends = ends.select("filter_id", F.inline(F.array(F.struct(F.col("lo").alias("x"), F.lit(0).cast("long").alias("c")), F.struct(F.col("hi").alias("x"), (F.col("n") - 1).alias("c")))), "n")
    return by_key(some.unionByName(ends).distinct())


def by_key(knots: DataFrame) -> DataFrame:
    """Pieces between knots in order of x (ranks don't fall)."""
    order = Window.partitionBy("filter_id").orderBy("x", "c")
    rows = knots.select("filter_id", "n", F.col("x").alias("x0"), F.col("c").alias("c0"), F.lead("x").over(order).alias("x1"), F.lead("c").over(order).alias("c1"), (F.row_number().over(order) - 1).cast("long").alias("piece"))
    rows = rows.where("x1 is not null or piece = 0")
    return rows.select("filter_id", "piece", "x0", F.coalesce("x1", "x0").alias("x1"), "c0", F.coalesce("c1", "c0").alias("c1"), "n")


def fit_sketch(keys: DataFrame, pieces: int) -> DataFrame:
    """Knots at approximate quantiles: one pass, mergeable; only the false-positive rate depends on their accuracy."""
    shares = [i / pieces for i in range(1, pieces)]
    rows = keys.groupBy("filter_id").agg(F.percentile_approx("k", shares, 10_000).alias("q"), F.min("k").alias("lo"), F.max("k").alias("hi"), F.count(F.lit(1)).alias("n"))
    inner = F.transform(F.sequence(F.lit(1), F.lit(pieces - 1)), lambda i: F.struct(F.element_at("q", i).alias("x"), F.floor(i * (F.col("n") - 1) / pieces).cast("long").alias("c")))
    ends = F.array(F.struct(F.col("lo").alias("x"), F.lit(0).cast("long").alias("c")), F.struct(F.col("hi").alias("x"), (F.col("n") - 1).alias("c")))
    knots = rows.select("filter_id", F.inline(F.concat(ends, inner)), "n").where("x is not null")
    # Of knots at one key the least rank stays, but the last key keeps its own.
    edge = rows.select("filter_id", F.col("hi").alias("_hi"), (F.col("n") - 1).alias("_last"))
    knots = knots.groupBy("filter_id", "x", "n").agg(F.min("c").alias("c")).join(edge, "filter_id")
    return by_key(knots.select("filter_id", "x", F.when(F.col("x") == F.col("_hi"), F.when(F.col("n") > 1, F.col("_last")).otherwise(0)).otherwise(F.col("c")).alias("c"), "n"))


def locate(points: DataFrame, pieces: DataFrame, at: str) -> DataFrame:
    """points with the piece that holds each: the last whose first knot isn't beyond it, and the filter's ends."""
    ends = pieces.groupBy("filter_id").agg(F.min("x0").alias("lo"), F.max("x1").alias("hi"), F.max("n").alias("fn"))
    found = asof(points, pieces, at, "x0", ["x1", "c0", "c1"])
    return found.join(ends, "filter_id")


def cdf(points: DataFrame, pieces: DataFrame, at: str = "x") -> DataFrame:
    """points with cdf in [0, 1]: 0 left of the first knot, 1 right of the last."""
    x = F.col(at)
    line = (F.col("c0") + (x - F.col("x0")) / F.when(F.col("x1") > F.col("x0"), F.col("x1") - F.col("x0")).otherwise(1) * (F.col("c1") - F.col("c0"))) / F.col("fn")
    value = F.when(x < F.col("lo"), 0.0).when(x > F.col("hi"), 1.0).otherwise(line)
    return locate(points, pieces, at).select(*points.columns, value.alias("cdf"))


def fit_cubic(ranked: DataFrame, keys_per_piece: int) -> DataFrame:
    """Pieces with end slopes m0, m1 of a monotone cubic: neighbouring chords' harmonic mean, the chord's own at the ends."""
    pieces = fit_spline(ranked, keys_per_piece)
    order = Window.partitionBy("filter_id").orderBy("piece")
    chord = (F.col("c1") - F.col("c0")) / F.when(F.col("x1") > F.col("x0"), F.col("x1") - F.col("x0")).otherwise(1).cast("double")
    rows = pieces.withColumn("chord", chord).withColumn("_before", F.lag("chord").over(order)).withColumn("_after", F.lead("chord").over(order))
    mean = lambda a, b: F.when((a > 0) & (b > 0), 2 * a * b / (a + b)).otherwise(0.0)  # noqa: E731  within three chords, so monotone
    c = F.col("chord")
    return rows.withColumn("m0", F.when(F.col("_before").isNull(), c).otherwise(mean(F.col("_before"), c))).withColumn("m1", F.when(F.col("_after").isNull(), c).otherwise(mean(c, F.col("_after")))).drop("_before", "_after")


def cubic_cdf(points: DataFrame, cubic: DataFrame, at: str = "x") -> DataFrame:
    ends = cubic.groupBy("filter_id").agg(F.min("x0").alias("lo"), F.max("x1").alias("hi"), F.max("n").alias("fn"))
    rows = asof(points, cubic, at, "x0", ["x1", "c0", "c1", "m0", "m1"]).join(ends, "filter_id")
    h = (F.col("x1") - F.col("x0")).cast("double")
    t = F.when(h > 0, (F.col(at) - F.col("x0")) / h).otherwise(0.0)
    value = F.col("c0") * (1 + 2 * t) * (1 - t) * (1 - t) + h * F.col("m0") * t * (1 - t) * (1 - t) + F.col("c1") * t * t * (3 - 2 * t) + h * F.col("m1") * t * t * (t - 1)
    value = F.when(F.col(at) < F.col("lo"), 0.0).when(F.col(at) > F.col("hi"), 1.0).otherwise(value / F.col("fn"))
    return rows.select(*points.columns, value.alias("cdf"))


def fit_linear_tree(ranked: DataFrame, fanout: int) -> DataFrame:
    """A regression line for each of fanout equal ranges of ranks: not monotone where ranges meet (a control)."""
    rows = ranked.withColumn("leaf", F.expr(f"rk * {fanout} div n"))
    origin = Window.partitionBy("filter_id", "leaf")
    rows = rows.withColumn("_x", (F.col("k") - F.min("k").over(origin)).cast("double"))
    return rows.groupBy("filter_id", "leaf").agg(F.min("k").alias("x0"), F.max("k").alias("x1"), F.regr_slope(F.col("rk").cast("double"), "_x").alias("slope"), F.regr_intercept(F.col("rk").cast("double"), "_x").alias("intercept"))
