"""Keys: order-preserving encodings, portable pseudo-random values and the key sets of the experiments.

Expressions are SQL text that Spark and DuckDB read alike; where their functions differ a key set has a
second text. All arithmetic stays in 64-bit integers or, where marked, in 38-digit decimals.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import load

P = 2**31 - 1
BITS50 = 1 << 50


def pair(i: int) -> tuple[int, int]:
    """The i-th pair of multiplier and increment."""
    return pow(48271, i + 3, P), pow(69621, 2 * i + 5, P)


def mix(x: str, i: int) -> str:
    """A bijection of 0..P-1: an affine map and a fifth power modulo P; no product exceeds 62 bits."""
    a, b = pair(i)
    v = f"((({x}) % {P} * {a} + {b}) % {P})"
    square = f"({v} * {v} % {P})"
    return f"({square} * {square} % {P} * {v} % {P})"


def mixed(x: np.ndarray, i: int) -> np.ndarray:
    """``mix`` of 64-bit integers as an array."""
    a, b = pair(i)
    v = np.fmod(np.fmod(x, P) * a + b, P)
    square = np.fmod(v * v, P)
    return np.fmod(np.fmod(square * square, P) * v, P)


def uniform50(x: str, i: int = 0) -> str:
    return f"({mix(x, 2 * i)} * 524288 + {mix(x, 2 * i + 1)} % 524288)"


def normal50(x: str) -> str:
    """The sum of twelve uniform values, scaled to about 50 bits."""
    return "((" + " + ".join(mix(x, 40 + i) for i in range(12)) + ") * 43691)"


def spread_of(x: np.ndarray, bits: int = 16) -> np.ndarray:
    """``spread`` of 64-bit integers as an array."""
    out, sign, size = np.zeros(len(x), np.int64), np.sign(x), np.abs(x)
    for i in range(bits):
        out += (size >> i & 1) << (2 * i)
    return out * sign


def uniform50_of(x: np.ndarray, i: int = 0) -> np.ndarray:
    """``uniform50`` of 64-bit integers as an array."""
    return mixed(x, 2 * i) * 524288 + np.fmod(mixed(x, 2 * i + 1), 524288)


def normal50_of(x: np.ndarray) -> np.ndarray:
    """``normal50`` of 64-bit integers as an array."""
    return sum(mixed(x, 40 + i) for i in range(12)) * 43691


def cell_of(part: np.ndarray, price: np.ndarray) -> np.ndarray:
    return spread_of(part) * 2 + spread_of(np.floor(price / 100).astype(np.int64))


#: Expressions that are long as SQL, by arrays of the columns they read.
ARRAYS = {"uni50": (uniform50_of, ("o_orderkey",)), "norm": (normal50_of, ("o_orderkey",)), "cell": (cell_of, ("l_partkey", "l_extendedprice"))}


def spread(x: str, bits: int = 16) -> str:
    """The low bits of x at the even places."""
    return "(" + " + ".join(f"(({x}) // {1 << i}) % 2 * {1 << (2 * i)}" for i in range(bits)) + ")"


def spark_text(sql: str) -> str:
    return sql.replace("//", "div")


@dataclass(frozen=True)
class KeySet:
    """A key expression over a table; filter_id is one constant or a column's value."""

    name: str
    table: str
    expr: str
    duck: str = ""
    by: str = ""
    where: str = ""
    real: bool = False  # floating point, taken by its order-preserving image

    @property
    def spark_expr(self) -> str:
        return spark_text(self.expr)

    @property
    def duck_expr(self) -> str:
        return self.duck or self.expr


#: DuckDB text of ``float_key``.
FLOAT = "(CASE WHEN {0} < 0 THEN -1 ELSE 1 END * CAST(CAST(CAST(abs({0}) AS DOUBLE) AS BIT) AS BIGINT))"
_CELL = f"({spread('l_partkey')} * 2 + {spread('CAST(floor(l_extendedprice / 100) AS BIGINT)')})"
KEYSETS = {
    k.name: k
    for k in (
        KeySet("uni50", "orders", uniform50("o_orderkey")),
        KeySet("uni50_items", "lineitem", uniform50("(l_orderkey * 8 + l_linenumber)")),
        KeySet("price", "orders", "CAST(round(o_totalprice * 100) AS BIGINT)"),
        KeySet("norm", "orders", normal50("o_orderkey")),
        KeySet("time", "events", "unix_micros(CAST(ts AS TIMESTAMP))", "epoch_us(ts)"),
        KeySet("cell", "lineitem", _CELL),
        KeySet("ids", "lineitem", "l_suppkey * 1099511627776 + l_partkey * 1048576 + l_linenumber"),
        KeySet("exp", "events", "CAST(round(value * 100) AS BIGINT)"),
        KeySet("dense_orders", "orders", "o_orderkey"),
        KeySet("dense_events", "events", "event_id"),
        KeySet("dense_documents", "documents", "doc_id"),
        KeySet("dense_pages", "pages", "page_id"),
        KeySet("dense_customers", "customer", "c_custkey"),
        KeySet("order_date", "orders", "CAST(unix_date(CAST(o_orderdate AS DATE)) AS BIGINT)", "CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS BIGINT)"),
        KeySet("ship_date", "lineitem", "CAST(unix_date(CAST(l_shipdate AS DATE)) AS BIGINT)", "CAST(date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE)) AS BIGINT)"),
        KeySet("balance", "customer", "CAST(round(c_acctbal * 100) AS BIGINT)"),
        KeySet("float_balance", "customer", "c_acctbal", FLOAT.format("c_acctbal"), real=True),
        KeySet("float_supplier", "supplier", "s_acctbal", FLOAT.format("s_acctbal"), real=True),
        KeySet("float_price", "part", "p_retailprice", FLOAT.format("p_retailprice"), real=True),
        KeySet("float_vector", "embeddings", "element_at(embedding, 1)", FLOAT.format("embedding[1]"), real=True),
        KeySet("text_length", "documents", "n_chars"),
        KeySet("turn_ids", "conversations", "conv_id * 1048576 + turn"),
        KeySet("by_event_type", "events", "unix_micros(CAST(ts AS TIMESTAMP))", "epoch_us(ts)", by="event_type"),
        KeySet("by_return_flag", "lineitem", "CAST(round(l_extendedprice * 100) AS BIGINT)", by="l_returnflag"),
        KeySet("by_lang", "documents", "doc_id", by="lang"),
        KeySet("by_role", "conversations", "conv_id * 1048576 + turn", by="role"),
    )
}


def encode_key(column: Column, kind: str) -> Column:
    """A column as an order-preserving number: integer, money (hundredths), timestamp (microseconds), date (days), double."""
    if kind == "money":
        return F.round(column * 100).cast("long")
    if kind == "timestamp":
        return F.unix_micros(column.cast("timestamp"))
    if kind == "date":
        return F.unix_date(column.cast("date")).cast("long")
    if kind == "double":
        return F.when(~F.isnan(column.cast("double")), column.cast("double"))
    return column.cast("long")


def encode_string_prefix(column: Column, width: int = 8) -> Column:
    """The first bytes of a string as one unsigned number; shorter strings are filled with zero bytes, so order is kept."""
    digits = F.rpad(F.hex(F.substring(column.cast("binary"), 1, width)), 2 * width, "0")
    high, low = (F.conv(F.substring(digits, at, width), 16, 10).cast("decimal(38,0)") for at in (1, width + 1))
    return (high * F.lit(1 << 4 * width).cast("decimal(38,0)") + low).cast("decimal(20,0)")


def float_key(column: Column) -> Column:
    """The order-preserving whole number of a double: its bits, those of negative numbers turned round. Nulls and NaN have none; -0.0 is 0.0."""

    @F.pandas_udf("long")
    def image(x: pd.Series) -> pd.Series:
        v = x.to_numpy(np.float64, na_value=np.nan) + 0.0
        bits = v.view(np.int64)
        return pd.Series(np.where(bits >= 0, bits, np.int64(-(1 << 63)) - bits), dtype="Int64").mask(np.isnan(v))

    return image(column.cast("double"))


def key_rows(spark: SparkSession, sf_dir: str, keyset: KeySet) -> DataFrame:
    """filter_id, k of every row with a key."""
    df = load(spark, sf_dir, keyset.table)
    if keyset.where:
        df = df.where(keyset.where)
    name = F.col(keyset.by).cast("string") if keyset.by else F.lit(keyset.name)
    k = F.expr(keyset.spark_expr)
    return df.select(name.alias("filter_id"), (float_key(k) if keyset.real else k).alias("k")).where("k is not null")


def key_column(spark: SparkSession, sf_dir: str, keyset: KeySet) -> DataFrame:
    """k of every row with a key, by arrays where the key's expression is long."""
    if keyset.name not in ARRAYS:
        return key_rows(spark, sf_dir, keyset).select(F.col("k").cast("long").alias("k"))
    of, columns = ARRAYS[keyset.name]

    def keys(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(of(*[b.column(c).to_numpy() for c in columns]))], names=["k"])

    return load(spark, sf_dir, keyset.table).select(*columns).dropna().mapInArrow(keys, "k long")


def distinct_keys(rows: DataFrame) -> DataFrame:
    """filter_id, k, mult: the key set and how often each key occurs. Partial counts run before the shuffle."""
    return rows.groupBy("filter_id", "k").agg(F.count(F.lit(1)).alias("mult"))


def keys(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return distinct_keys(key_rows(spark, sf_dir, KEYSETS[name]))
