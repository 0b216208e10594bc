"""Growth of a filter beyond the keys that its model was fitted to."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .filter import GridFilter, build_filter


def predicted_fpr(n_now: float, n_fitted: float, grid: int) -> float:
    """Keys of the same distribution fill cells in proportion."""
    return n_now / (n_fitted * grid)


def segment_skew(f: GridFilter) -> DataFrame:
    """Per filter: how unevenly its segments are filled against beta keys each."""
    return f.segments.groupBy("filter_id").agg(F.count(F.lit(1)).alias("segments"), F.max("ones").cast("long").alias("most"), F.round(F.avg("ones"), 6).alias("mean"), F.round(F.stddev_pop("ones"), 6).alias("deviation"))


def rebuild_if(f: GridFilter, keys: DataFrame, ratio: float) -> tuple[GridFilter, bool]:
    """A filter fitted anew once its keys are more than ratio times those of its fit: one aggregated row decides."""
    now = keys.count()
    fitted = f.meta.agg(F.sum("n")).first()[0] or 0
    if now <= ratio * fitted:
        return f, False
    s = dict(f.settings.__dict__)
    return build_filter(keys, s.pop("grid"), **s), True
