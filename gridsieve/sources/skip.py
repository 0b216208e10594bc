"""File skipping by filters kept beside a table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import probe
from ..operators.filter import GridFilter, build_filter


def write_guarded(df: DataFrame, root: str, key: str, files: int, grid: int = 256, keys_per_piece: int = 100) -> None:
    """df as files by key range, with a filter for each file beside them."""
    df.repartitionByRange(files, key).sortWithinPartitions(key).write.parquet(f"{root}/data")
    rows = df.sparkSession.read.parquet(f"{root}/data").select(F.col("_metadata.file_path").alias("filter_id"), F.col(key).alias("k")).where("k is not null").distinct()
    build_filter(rows, grid, keys_per_piece=keys_per_piece).save(f"{root}/filter")


def surviving_files(spark: SparkSession, root: str, lo: int, hi: int) -> list[str]:
    """Paths of the files that may hold a key of [lo, hi]; one short list for one query's plan."""
    f = GridFilter.load(spark, f"{root}/filter")
    return [r["filter_id"] for r in probe.probe_all(f, spark.createDataFrame([(0, lo, hi)], "qid long, p long, q long")).where("maybe").select("filter_id").collect()]


def guarded_read(spark: SparkSession, root: str, key: str, lo: int, hi: int) -> DataFrame:
    """The rows of [lo, hi], read from surviving files only; the exact predicate stays on the scan."""
    paths = surviving_files(spark, root, lo, hi)
    every = spark.read.parquet(f"{root}/data")
    df = spark.read.schema(every.schema).parquet(*paths) if paths else every.limit(0)
    return df.where(F.col(key).between(lo, hi))


def interval_of(predicates: list[tuple[str, int]]) -> tuple[int, int]:
    """The one integer interval of a conjunction of (operator, value); empty ones have lo > hi."""
    lo, hi = -(1 << 63), (1 << 63) - 1
    for op, v in predicates:
        if op in (">", ">=", "="):
            lo = max(lo, v + (op == ">"))
        if op in ("<", "<=", "="):
            hi = min(hi, v - (op == "<"))
    return lo, hi


def prefilter_range_join(left: DataFrame, right: DataFrame, f: GridFilter) -> DataFrame:
    """left(qid, p, q) with right(k, ...) rows in the range; left rows that meet no key are dropped before the join."""
    name = f.meta.select("filter_id")
    hit = probe.probe(f, left.crossJoin(F.broadcast(name))).where("maybe").select(*left.columns)  # one filter
    return probe.range_pairs(hit, right).join(right, "k")
