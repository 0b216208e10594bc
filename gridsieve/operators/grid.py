"""The sparse bit grid: keys to cells by the model, ones, and segments."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import locate


def cell(x: Column, x0: Column, x1: Column, c0: Column, c1: Column, grid: int, numeric: str = "exact") -> Column:
    """The cell of x within a piece; exact in 38-digit integers, or in doubles capped at the piece's end."""
    if numeric == "double":
        far = lambda a, b: (a.cast("decimal(19,0)") - b.cast("decimal(19,0)")).cast("double")
        slope = (c1 - c0) * F.lit(float(grid)) / F.when(x1 > x0, far(x1, x0)).otherwise(1.0)
        return F.least(c1 * grid, c0 * grid + F.floor(far(x, x0) * slope)).cast("long")
    wide = lambda c: c.cast("decimal(38,0)")
    far = lambda a, b: a.cast("decimal(19,0)") - b.cast("decimal(19,0)")  # noqa: E731  knots may be more than 2^63 apart
    rise = ((c1 - c0).cast("decimal(19,0)") * F.lit(grid).cast("decimal(18,0)")).cast("decimal(18,0)")
    share = F.call_function("div", wide(far(x, x0) * rise), wide(F.when(x1 > x0, far(x1, x0)).otherwise(1)))
    return (c0 * grid + share).cast("long")


def place(points: DataFrame, pieces: DataFrame, grid: int, at: str = "k", out: str = "pos", numeric: str = "exact", edge: str = "clamp") -> DataFrame:
    """points with their cell. Outside the hull: the first or last cell (clamp), or -1 and n * grid (guard)."""
    rows = locate(points, pieces, at)
    x = F.col(at)
    inside = cell(x, F.col("x0"), F.col("x1"), F.col("c0"), F.col("c1"), grid, numeric)
    left, right = (F.lit(0), F.col("fn") * grid - 1) if edge == "clamp" else (F.lit(-1), F.col("fn") * grid)
    pos = F.when(x < F.col("lo"), left).when(x > F.col("hi"), right).otherwise(inside)
    return rows.select(*points.columns, pos.cast("long").alias(out))


def place_ranked(ranked: DataFrame, pieces: DataFrame, grid: int, keys_per_piece: int | None, numeric: str = "exact") -> DataFrame:
    """Cells of the keys themselves: the piece follows from the rank, so pieces join by equality."""
    s = keys_per_piece or (1 << 62)
    last = F.col("n") - 1
    number = F.least(F.expr(f"rk div {s}"), F.when(last > 0, F.expr(f"(n - 2) div {s}")).otherwise(0))
    rows = ranked.withColumn("piece", number).join(pieces.drop("n"), ["filter_id", "piece"])
    return rows.select("filter_id", "k", "n", cell(F.col("k"), F.col("x0"), F.col("x1"), F.col("c0"), F.col("c1"), grid, numeric).alias("pos"))


def ones(positions: DataFrame) -> DataFrame:
    """filter_id, pos, mult: the cells that hold keys and how many."""
    return positions.groupBy("filter_id", "pos").agg(F.count(F.lit(1)).cast("int").alias("mult"))


def segment(cells: DataFrame, grid: int, beta: int = 100) -> DataFrame:
    """cells with their segment of grid * beta cells and the place in it."""
    width = grid * beta
    return cells.withColumn("seg", F.floor(F.col("pos") / F.lit(width)).cast("long")).withColumn("local", F.pmod("pos", F.lit(width)))
