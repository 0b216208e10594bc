"""Streaming queries; each equals its batch answer."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.keyspace import keys, mix
from ..operators import probe
from ..sources import blockstore
from ..sources.tables import load, shared_path
from ..streaming import streams
from . import baselines
from . import oracle as o
from .core import K, S, price
from .registry import query

c = F.col


def aggs():
    return F.count(F.lit(1)).alias("n"), F.count_if(c("event_type") == "error").alias("errors")


def started(rows, *more):
    return rows.select(F.unix_micros(c("w.start")).alias("start"), *more, "n", "errors")


COUNTS = "count(*) AS n, count(*) FILTER (event_type = 'error') AS errors"


@query("stream_tumbling", f"SELECT epoch_us(date_trunc('day', ts)) AS start, {COUNTS} FROM events GROUP BY 1")
def stream_tumbling(spark, d):
    rows = streams.run_to_table(started(streams.windowed(streams.table_stream(spark, d, "events"), "tumbling", *aggs())), "complete")
    return rows.drop("_batch")


@query("stream_sliding", f"SELECT epoch_us(date_trunc('day', ts)) - back * 86400000000 AS start, {COUNTS} FROM events, (VALUES (0), (1)) v(back) GROUP BY 1")
def stream_sliding(spark, d):
    return streams.run_to_table(started(streams.windowed(streams.table_stream(spark, d, "events"), "sliding", *aggs())), "complete").drop("_batch")


@query("stream_session", """WITH g AS (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= 3600000000 THEN 0 ELSE 1 END AS fresh FROM events),
    s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS no FROM g) SELECT user_id, min(epoch_us(ts)) AS start, count(*) AS n, count(*) FILTER (event_type = 'error') AS errors FROM s GROUP BY user_id, no""")
def stream_session(spark, d):
    return streams.run_to_table(started(streams.windowed(streams.table_stream(spark, d, "events"), "session", *aggs()), "user_id"), "complete").drop("_batch")


@query("stream_late_data", "SELECT epoch_us(date_trunc('day', ts)) AS start, count(*) AS n FROM events WHERE event_id % 2 = 0 OR epoch_us(ts) >= (SELECT max(epoch_us(ts)) FROM events WHERE event_id % 2 = 0) - 86400000000 * 2 GROUP BY 1")
def stream_late_data(spark, d):
    """Two batches: the second comes late. Rows behind the watermark, which the first batch's newest row set, are dropped."""
    src = shared_path(spark, "late")
    e = load(spark, d, "events").select("event_id", c("ts").cast("timestamp").alias("ts"))
    newest = e.where("event_id % 2 = 0").agg(F.max(F.unix_micros("ts")).alias("m")).first()["m"]
    e.where("event_id % 2 = 0").coalesce(1).write.parquet(f"{src}/a")
    e.where("event_id % 2 = 1").coalesce(1).write.parquet(f"{src}/b")
    out, marks = shared_path(spark, "late-out"), shared_path(spark, "late-marks")

    def write(batch, number):
        batch.withColumn("_batch", F.lit(number)).write.mode("append").parquet(out)

    for part in ("a", "b"):
        stream = spark.readStream.schema(e.schema).parquet(f"{src}/[{'a' if part == 'a' else 'ab'}]")
        kept = stream.withWatermark("ts", "2 days").dropDuplicatesWithinWatermark(["event_id"])
        kept.writeStream.foreachBatch(write).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.parquet(out)
    assert newest is not None
    return rows.groupBy(F.unix_micros(F.date_trunc("day", "ts")).alias("start")).agg(F.count(F.lit(1)).alias("n"))


@query("stream_segment_state", o.chain(baselines.frozen("k % 15 <> 1"), f"SELECT filter_id, pos // {K * 100} AS seg, pos % {K * 100} AS local, CAST(mult AS BIGINT) AS mult FROM ones"))
def stream_segment_state(spark, d):
    """The batch update's operations as a stream over the filter's own cells."""
    _, f, ops = baselines.base(spark, d, dup=True)
    width = f.settings.width
    placed = f.place(ops, "k", "pos").select("filter_id", "pos", F.when(c("op") == "insert", 1).otherwise(-1).cast("long").alias("change"))
    first = f.ones().select("filter_id", "pos", c("mult").cast("long").alias("change"))
    src = shared_path(spark, "ops")
    rows = first.union(placed).groupBy("filter_id", "pos").agg(F.sum("change").alias("change"))
    rows.select("filter_id", F.floor(c("pos") / width).cast("long").alias("seg"), (c("pos") % width).alias("local"), "change").where("change <> 0").repartition(2).write.parquet(src)
    stream = spark.readStream.schema("filter_id string, seg long, local long, change long").option("maxFilesPerTrigger", 1).parquet(src)
    return streams.latest(streams.run_to_table(streams.segment_states(stream, f.settings), "update"))


PROBED = o.filter_ctes("price", S, K) | {"pts": "SELECT 'price' AS filter_id, event_id AS qid, CAST(round(value * 100) AS BIGINT) * 1000 AS x FROM events WHERE value IS NOT NULL", "cc": o.place("pts", "x", "pos", K)}


@query("stream_probe", o.chain(PROBED, "SELECT cc.qid, o.pos IS NOT NULL AS maybe FROM cc LEFT JOIN ones o ON cc.filter_id = o.filter_id AND cc.pos = o.pos"))
def stream_probe(spark, d):
    """Each micro-batch is probed against the stored filter."""
    f = price(spark, d).stored()
    stream = streams.table_stream(spark, d, "events").where("value is not null").select(F.lit("price").alias("filter_id"), c("event_id").alias("qid"), (F.round(c("value") * 100).cast("long") * 1000).alias("x"))
    out = shared_path(spark, "probed")

    def write(batch, number):
        probe.probe_point(f, batch).select("qid", "maybe").write.mode("append").parquet(out)

    stream.writeStream.foreachBatch(write).option("checkpointLocation", shared_path(spark, "marks")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out)


@query("stream_dedup", "SELECT user_id, event_type, count(DISTINCT epoch_us(ts)) AS n FROM events GROUP BY 1, 2")
def stream_dedup(spark, d):
    twice = streams.table_stream(spark, d, "events").withColumn("ts", c("ts").cast("timestamp"))
    twice = twice.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["user_id", "event_type", "ts"])
    return streams.run_to_table(twice.select("user_id", "event_type", "ts")).groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))


NEW = f"{mix('event_id', 97)} * 524288 + event_id"


@query("stream_flush", f"SELECT CAST(count(*) AS BIGINT) AS n, CAST(min(k) AS BIGINT) AS lo, CAST(max(k) AS BIGINT) AS hi FROM (SELECT DISTINCT {o.uniform50('o_orderkey')} AS k FROM orders UNION SELECT {NEW} FROM events WHERE event_type = 'purchase')")
def stream_flush(spark, d):
    """Each micro-batch is flushed as a run of blocks with filters, and the runs are compacted at the end."""
    state = {"store": blockstore.load(keys(spark, d, "uni50").select("k"), 2, 1000, 256, keys_per_piece=100)}

    def write(batch, number):
        if batch.limit(1).count():
            state["store"] = blockstore.write_batch(state["store"], batch.select("k").distinct())

    stream = streams.table_stream(spark, d, "events").where("event_type = 'purchase'").select(F.expr(NEW).alias("k"))
    stream.writeStream.foreachBatch(write).option("checkpointLocation", shared_path(spark, "marks")).trigger(availableNow=True).start().awaitTermination()
    return blockstore.compact(state["store"]).data.agg(F.countDistinct("k").alias("n"), F.min("k").alias("lo"), F.max("k").alias("hi"))


@query("stream_window_filters", o.chain({"base": "SELECT DISTINCT CAST(date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS BIGINT) AS day, epoch_us(ts) AS k FROM events", "kept": "SELECT * FROM base WHERE day > (SELECT max(day) FROM base) - 5"}, "SELECT CAST(day AS VARCHAR) AS filter_id, count(*) AS n, min(k) AS lo, max(k) AS hi FROM kept GROUP BY 1"))
def stream_window_filters(spark, d):
    """A filter a day, the last five days kept; the stream's batches are appended to a table the filters are built from."""
    stream = streams.table_stream(spark, d, "events").select("ts", F.unix_micros(c("ts").cast("timestamp")).alias("k"))
    f = streams.filters_by_day(streams.run_to_table(stream), "k", 64, 100, 5).stored()
    own = f.meta.select("filter_id", c("lo").alias("p"), c("hi").alias("q"))
    assert probe.probe(f, own.withColumn("qid", F.lit(0))).where("not maybe").count() == 0
    return f.meta.select("filter_id", "n", "lo", "hi")


