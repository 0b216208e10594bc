"""Structured Streaming around the filters: windows over probe outcomes, late data, segment state, flushes.

Sources are Parquet folders read with a schema; results go to Parquet or memory sinks with ``availableNow``, so a
stream over a finite table ends with the batch answer.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.filter import GridFilter, Settings, build_filter
from ..sources.tables import load, shared_path


def table_stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table's Parquet file as a stream."""
    schema = load(spark, sf_dir, name).schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns its rows; update and complete modes keep the last state of each batch."""
    spark = stream.sparkSession
    path, marks = shared_path(spark, "stream"), shared_path(spark, "marks")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", marks).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number)).write.mode("append").parquet(path)

    stream.writeStream.foreachBatch(write).option("checkpointLocation", marks).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(path)


def windowed(events: DataFrame, kind: str, *aggs) -> DataFrame:
    """Counts over tumbling days, two-day windows sliding by a day, or sessions of a user ending after an hour's pause."""
    ts = F.col("ts").cast("timestamp")
    rows = events.withColumn("ts", ts).withWatermark("ts", "1 hour")
    if kind == "session":
        return rows.groupBy(F.session_window("ts", "1 hour").alias("w"), "user_id").agg(*aggs)
    return rows.groupBy(F.window("ts", "1 day").alias("w") if kind == "tumbling" else F.window("ts", "2 days", "1 day").alias("w")).agg(*aggs)


def segment_states(ops: DataFrame, settings: Settings) -> DataFrame:
    """ops(filter_id, seg, local, change) as a stream to filter_id, seg, local, mult: the state of a segment is its
    cells and their multiplicities, a few times beta numbers; each batch gives the touched segments anew."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        cells = dict(zip(*state.get, strict=True)) if state.exists else {}
        for b in batches:
            for local, change in zip(b["local"].tolist(), b["change"].tolist(), strict=True):
                cells[local] = cells.get(local, 0) + change
        cells = {k: v for k, v in cells.items() if v > 0}
        state.update((list(cells), list(cells.values())))
        yield pd.DataFrame({"filter_id": key[0], "seg": key[1], "local": list(cells), "mult": list(cells.values())}) if cells else pd.DataFrame({"filter_id": [key[0]], "seg": [key[1]], "local": [-1], "mult": [0]})

    return ops.groupBy("filter_id", "seg").applyInPandasWithState(update, "filter_id string, seg long, local long, mult long", "locals array<long>, mults array<long>", "update", GroupStateTimeout.NoTimeout)


def latest(states: DataFrame) -> DataFrame:
    """Of each segment the rows of its last batch."""
    last = states.groupBy("filter_id", "seg").agg(F.max("_batch").alias("_batch"))
    return states.join(last, ["filter_id", "seg", "_batch"]).where("mult > 0").drop("_batch")


def filters_by_day(events: DataFrame, key: str, grid: int, keys_per_piece: int, retain_days: int | None = None) -> GridFilter:
    """A filter for each day of events; days older than the retention before the last one are left out."""
    day = F.unix_date(F.col("ts").cast("date"))
    rows = events.select(day.alias("_day"), F.col(key).alias("k")).where("k is not null")
    if retain_days is not None:
        newest = rows.agg(F.max("_day").alias("_new"))
        rows = rows.crossJoin(F.broadcast(newest)).where(F.col("_day") > F.col("_new") - retain_days)  # one row
    return build_filter(rows.select(F.col("_day").cast("string").alias("filter_id"), "k").distinct(), grid, keys_per_piece=keys_per_piece)


