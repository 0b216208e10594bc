"""Small helpers that the corpus operators share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: A word is a run of anything but the ASCII white space characters.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of this machine only in local mode, where the session names none."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        path = tempfile.mkdtemp(prefix="gridsieve-")
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(path)
    return path


def stored(df: DataFrame, name: str) -> DataFrame:
    """df written as Parquet to the shared folder and read back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    # What the step shuffles isn't read again: Spark drops those files as the write ends.
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def text_of(column: str = "text") -> Column:
    """The text, empty where it is null."""
    return F.coalesce(F.col(column), F.lit(""))


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


#: Bytes of the tables read (as their files say) that a shuffle partition is made for.
PARTITION_BYTES = 128 << 20


def partitions(df: DataFrame) -> int:
    """The session's number of shuffle partitions, more where the tables that df reads are larger than that many tasks can hold."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())]
    size = sum(x for x in sizes if x < 1 << 60)  # tables made in memory have no known size
    return min(max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-size // PARTITION_BYTES)), 1 << 20)


#: A key is frequent when it has more than this part of all rows that have partners: there can't be more such keys.
FREQUENT_KEYS = 10_000


def meeting(rows: DataFrame, wanted: DataFrame, key: list[str]) -> DataFrame:
    """rows with wanted(key, n, ...), n being how often a key occurs among the rows.

    Frequent keys, fewer than FREQUENT_KEYS by their definition, are met by broadcast, so that none of them is one task; the others by shuffle.
    """
    bound = wanted.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("_n")).first()["_n"] / FREQUENT_KEYS
    frequent, others = wanted.where(F.col("n") > bound), wanted.where(F.col("n") <= bound)
    met = rows.join(F.broadcast(frequent), key)
    return met.unionByName(rows.join(F.broadcast(frequent.select(*key)), key, "left_anti").join(others, key))


#: Bits of the map by which rows without a partner are told apart before a join moves them.
BITMAP_BITS = 1 << 22


def may_match(rows: DataFrame, key: Column, wanted: DataFrame, wanted_key: Column) -> DataFrame:
    """The rows whose key (a long) may be among the wanted ones, by a bitmap of fixed size: its broadcast never grows."""
    place = lambda c: F.pmod(F.xxhash64(c), F.lit(BITMAP_BITS))
    at = place(wanted_key)
    maps = wanted.groupBy(F.bitmap_bucket_number(at).alias("_bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("_bits"))
    columns = rows.columns
    rows = rows.withColumn("_bucket", F.bitmap_bucket_number(place(key))).withColumn("_bit", F.bitmap_bit_position(place(key)))
    rows = rows.join(F.broadcast(maps), "_bucket")  # at most BITMAP_BITS / 8 bytes
    byte = F.conv(F.hex(F.substring(F.col("_bits"), (F.col("_bit") / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return rows.where(F.pmod(F.floor(byte / F.pow(F.lit(2), F.pmod("_bit", F.lit(8)))), F.lit(2)) == 1).select(*columns)
