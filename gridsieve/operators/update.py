"""Inserts and deletes on a filter whose model stays as it is: only touched segments are written anew."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import grid as grids
from .filter import GridFilter, decode_segments, encode_segments


def placed_ops(f: GridFilter, ops: DataFrame) -> DataFrame:
    """ops(filter_id, op, k) as net changes of cells: filter_id, pos, seg, change. Order doesn't matter to a net."""
    rows = f.place(ops, "k", "pos").groupBy("filter_id", "pos").agg(F.sum(F.when(F.col("op") == "insert", 1).otherwise(-1)).alias("change"))
    return rows.withColumn("seg", F.floor(F.col("pos") / F.lit(f.settings.width)).cast("long"))


def apply_ops(f: GridFilter, ops: DataFrame, allow_unsafe: bool = False) -> tuple[GridFilter, DataFrame]:
    """The new filter, and touched(filter_id, seg). Deletes need repeats of cells (dup) or they lose other keys' cells.

    Inserts are of new keys: one that is present counts once more in its cell, as a filter can't tell. Deletes beyond a
    cell's multiplicity are rejected: a cell never goes below zero.
    """
    s = f.settings
    changes = placed_ops(f, ops)
    touched = changes.select("filter_id", "seg").distinct()
    old = f.segments.join(touched, ["filter_id", "seg"], "left_semi")
    kept = f.segments.join(touched, ["filter_id", "seg"], "left_anti")
    ones = decode_segments(old, s)
    if not s.dup and not allow_unsafe:
        changes = changes.where("change > 0")
    rows = ones.join(changes.select("filter_id", "pos", "change"), ["filter_id", "pos"], "full")
    mult = F.coalesce("mult", F.lit(0)) + F.coalesce("change", F.lit(0))
    mult = mult if s.dup else F.when(F.coalesce("change", F.lit(0)) < 0, 0).otherwise(F.least(F.lit(1), F.greatest(mult, F.coalesce("mult", F.lit(0)))))
    rows = rows.select("filter_id", "pos", mult.cast("int").alias("mult")).where("mult > 0")
    columns = ["filter_id", "seg", "ones", "nbits", "codec", "payload"]
    segments = kept.select(*columns).unionByName(encode_segments(rows, s).select(*columns))
    from .filter import running

    segments = running(segments, F.floor(F.col("seg") / 4096), "seg", {"nonempty_idx": F.lit(1), "ones_upto": F.col("ones")})
    bounds = ops.where("op = 'insert'").groupBy("filter_id").agg(F.min("k").alias("_lo"), F.max("k").alias("_hi"))
    meta = f.meta.join(bounds, "filter_id", "left").select("filter_id", "n", "lo", "hi", (F.col("below") | F.coalesce(F.col("_lo") < F.col("lo"), F.lit(False))).alias("below"), (F.col("above") | F.coalesce(F.col("_hi") > F.col("hi"), F.lit(False))).alias("above"))
    return replace(f, segments=segments, meta=meta), touched


def with_slack(segments: DataFrame, slack: float = 0.25) -> DataFrame:
    """segments with capacity_bits: whole bytes with room for growth."""
    return segments.withColumn("capacity_bits", (F.ceil(F.col("nbits") * (1 + slack) / 8) * 8).cast("long"))


def reallocations(before: DataFrame, after: DataFrame, slack: float = 0.25) -> DataFrame:
    """Touched segments by whether their new code fits the old capacity."""
    old = with_slack(before, slack).select("filter_id", "seg", "capacity_bits", F.col("nbits").alias("_old"))
    new = after.select("filter_id", "seg", "nbits")
    rows = new.join(old, ["filter_id", "seg"], "left").where(F.col("_old").isNull() | (F.col("_old") != F.col("nbits")))
    return rows.groupBy("filter_id").agg(F.count(F.lit(1)).alias("changed"), F.count_if(F.col("capacity_bits") >= F.col("nbits")).alias("in_place"), F.count_if(F.col("capacity_bits").isNull() | (F.col("capacity_bits") < F.col("nbits"))).alias("moved"))


def rebuilt_ones(f: GridFilter, keys: DataFrame) -> DataFrame:
    """What the ones must be for these keys under the frozen model."""
    return grids.ones(f.place(keys.select("filter_id", "k"), "k", "pos"))
