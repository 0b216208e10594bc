"""Queries of the operators around the filters: sources, joins, aggregates, windows, functions, UDFs."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.asof import asof
from ..functions.keyspace import keys
from ..operators import bloom_ladder, grid, measure, model, probe
from ..operators.filter import PackedFilter, Settings, encode_segments, pack_filter, packed
from ..sources.tables import TABLES, load, shared_path
from . import oracle as o
from . import workload
from .core import K, PRICE, PRICE_PROBE, S, grid_ones, price, price_queries
from .registry import query

KEY_OF = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "events": "event_id", "documents": "doc_id", "embeddings": "vec_id", "pages": "page_id", "benchmark": "item_id", "labels": "doc_id", "conversations": "conv_id"}
c = F.col


def scan(name):
    key = KEY_OF[name]

    @query(f"scan_{name}", f"SELECT count(*) AS n, CAST(min({key}) AS BIGINT) AS lo, CAST(max({key}) AS BIGINT) AS hi FROM {name}")
    def run(spark, d):
        return load(spark, d, name).agg(F.count(F.lit(1)).alias("n"), F.min(key).cast("long").alias("lo"), F.max(key).cast("long").alias("hi"))


for _t in TABLES:
    scan(_t)


@query("scan_metadata", "SELECT count(*) AS n FROM orders")
def scan_metadata(spark, d):
    return load(spark, d, "orders").select("_metadata.file_path", "_metadata.row_index").where("file_path is not null").agg(F.countDistinct("row_index").alias("n"))


@query("source_range", "SELECT o_orderkey AS id, o_orderkey * o_orderkey AS square FROM orders WHERE o_orderkey IS NOT NULL")
def source_range(spark, d):
    """Numbers of the range source, from the least to the greatest order key, that are order keys."""
    orders = load(spark, d, "orders").select(c("o_orderkey").alias("id"))
    low, high = orders.agg(F.min("id"), F.max("id")).first()
    return spark.range(low or 0, (high if high is not None else -1) + 1).join(orders, "id").select("id", (c("id") * c("id")).alias("square"))


@query("source_csv_json", "SELECT 'csv' AS format, o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) AS k FROM orders UNION ALL SELECT 'json', o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) FROM orders")
def source_csv_json(spark, d):
    rows = load(spark, d, "orders").select("o_orderkey", F.round(c("o_totalprice") * 100).cast("long").alias("k"))
    out = None
    for kind in ("csv", "json"):
        path = shared_path(spark, kind)
        rows.write.format(kind).save(path)
        part = spark.read.schema("o_orderkey long, k long").format(kind).load(path).select(F.lit(kind).alias("format"), "o_orderkey", "k")
        out = part if out is None else out.union(part)
    return out


@query("sink_roundtrip", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS lines FROM lineitem GROUP BY 1")
def sink_roundtrip(spark, d):
    path = shared_path(spark, "sink")
    load(spark, d, "lineitem").select("l_returnflag", "l_orderkey", "l_linenumber").repartition("l_returnflag").sortWithinPartitions("l_orderkey").write.partitionBy("l_returnflag").parquet(path)
    return spark.read.parquet(path).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.sum("l_linenumber").alias("lines"))


@query("filter_between", "SELECT o_orderkey, o_orderstatus, CASE WHEN o_totalprice > 300000 THEN 'high' ELSE 'low' END AS band FROM orders WHERE o_totalprice BETWEEN 200000 AND 400000 AND o_orderstatus IN ('O', 'F') AND o_custkey IS NOT NULL")
def filter_between(spark, d):
    return load(spark, d, "orders").where(c("o_totalprice").between(200000, 400000) & c("o_orderstatus").isin("O", "F") & c("o_custkey").isNotNull()).select("o_orderkey", "o_orderstatus", F.when(c("o_totalprice") > 300000, "high").otherwise("low").alias("band"))


# ---- joins

NATIONS = "SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1"


@query("join_broadcast", NATIONS)
def join_broadcast(spark, d):
    """nation has 25 rows at every scale."""
    return load(spark, d, "customer").join(F.broadcast(load(spark, d, "nation")), F.expr("c_nationkey = n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("customers"))


JOINED = "SELECT o_orderstatus, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"
for _n, _h in (("join_sort_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    query(_n, JOINED)(lambda spark, d, h=_h: load(spark, d, "orders").join(load(spark, d, "lineitem").hint(h), F.expr("o_orderkey = l_orderkey")).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_linenumber").alias("lines")))

for _n, _how, _not in (("join_semi", "left_semi", ""), ("join_anti", "left_anti", "NOT ")):
    query(_n, f"SELECT o_orderkey FROM orders WHERE {_not}EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R')")(lambda spark, d, how=_how: load(spark, d, "orders").join(load(spark, d, "lineitem").where("l_returnflag = 'R'"), F.expr("o_orderkey = l_orderkey"), how).select("o_orderkey"))


@query("join_full", "SELECT coalesce(a.doc_id, b.doc_id) AS doc_id, a.quality, b.n_chars FROM labels a FULL JOIN (SELECT doc_id, n_chars FROM documents WHERE doc_id % 2 = 0) b ON a.doc_id = b.doc_id")
def join_full(spark, d):
    a, b = load(spark, d, "labels").select("doc_id", "quality"), load(spark, d, "documents").where("doc_id % 2 = 0").select("doc_id", "n_chars")
    return a.join(b, "doc_id", "full").select("doc_id", "quality", "n_chars")


@query("join_asof", o.chain({"keys": o.keys("price"), "q": o.uniform("price", 800, [0])}, "SELECT qid, q.p, k.k FROM q ASOF LEFT JOIN keys k ON q.filter_id = k.filter_id AND q.p >= k.k"))
def join_asof(spark, d):
    """With key ranges forced, so that carried rows are used."""
    ks = keys(spark, d, "price")
    cuts = [r["k"] for r in ks.where("k % 1500 = 7").orderBy("k").limit(40).collect()]
    return asof(workload.uniform(ks, "price", 800, [0]), ks.select("filter_id", "k"), "p", "k", [], cuts=cuts).select("qid", "p", "k")


RANGE_JOIN = o.chain({"keys": o.keys("price"), "q": o.uniform("price", 200, [20000])}, "SELECT qid, k.k FROM q JOIN keys k ON k.k BETWEEN q.p AND q.q")


@query("join_range", RANGE_JOIN)
def join_range(spark, d):
    ks = keys(spark, d, "price").select("k")
    qs = workload.uniform(ks.withColumn("filter_id", F.lit("price")), "price", 200, [20000]).select("qid", "p", "q")
    return probe.range_pairs(qs, ks).select("qid", "k")


@query("join_theta_nested_loop", "SELECT a.r_name AS a, b.r_name AS b FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey")
def join_theta_nested_loop(spark, d):
    """Five rows a side at every scale."""
    r = load(spark, d, "region")
    return r.select(c("r_regionkey").alias("i"), c("r_name").alias("a")).join(F.broadcast(r.select(c("r_regionkey").alias("j"), c("r_name").alias("b"))), c("i") < c("j")).select("a", "b")


@query("join_interval_time", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def join_interval_time(spark, d):
    """Events of a user within six hours, by six-hour bins."""
    e = load(spark, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(c("ts").cast("timestamp")).alias("t"))
    width = 6 * 3600 * 1_000_000
    a = e.where("event_type = 'error'").select("user_id", c("event_id").alias("a"), c("t").alias("ta"), F.explode(F.array(F.floor(c("t") / width), F.floor(c("t") / width) + 1)).alias("bin"))
    b = e.where("event_type = 'purchase'").select("user_id", c("event_id").alias("b"), c("t").alias("tb"), F.floor(c("t") / width).alias("bin"))
    return a.join(b, ["user_id", "bin"]).where((c("tb") > c("ta")) & (c("tb") <= c("ta") + width)).select("a", "b")


@query("join_cross", "SELECT r_name, w FROM region, (VALUES (1), (16), (256)) v(w)")
def join_cross(spark, d):
    return load(spark, d, "region").select("r_name").crossJoin(F.broadcast(spark.createDataFrame([(1,), (16,), (256,)], "w int")))


@query("join_lateral", "SELECT o_orderkey, x FROM orders, range(3) r(x) WHERE x < o_orderkey % 3 + 1")
def join_lateral(spark, d):
    rows = load(spark, d, "orders").select("o_orderkey", F.sequence(F.lit(0), c("o_orderkey") % 3).alias("xs"))
    return rows.lateralJoin(spark.tvf.explode(c("xs").outer()).toDF("x")).select("o_orderkey", "x")


# ---- aggregates

@query("agg_basic", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS total, max(l_partkey) AS most, count(*) FILTER (l_quantity > 25) AS large FROM lineitem GROUP BY 1")
def agg_basic(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.sum("l_linenumber").alias("total"), F.max("l_partkey").alias("most"), F.count_if(c("l_quantity") > 25).alias("large"))


@query("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def agg_distinct(spark, d):
    return load(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


for _n, _f, _sql in (("agg_rollup", "rollup", "ROLLUP (o_orderstatus, o_orderpriority)"), ("agg_cube", "cube", "CUBE (o_orderstatus, o_orderpriority)")):
    query(_n, f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {_sql}")(lambda spark, d, f=_f: getattr(load(spark, d, "orders"), f)("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")))


@query("agg_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def agg_grouping_sets(spark, d):
    a, b = c("o_orderstatus"), c("o_orderpriority")
    return load(spark, d, "orders").groupingSets([[a], [b], []], a, b).agg(F.count(F.lit(1)).alias("n"))


@query("agg_approx", "SELECT event_type, true AS users_near, true AS median_near FROM events GROUP BY 1")
def agg_approx(spark, d):
    """Sketches against exact values: both within five hundredths."""
    e = load(spark, d, "events").withColumn("t", F.unix_micros(c("ts").cast("timestamp")))
    rows = e.groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("a"), F.countDistinct("user_id").alias("e"), F.percentile_approx("t", 0.5, 1000).alias("m"), F.percentile("t", 0.5).alias("x"), (F.max("t") - F.min("t")).alias("s"))
    return rows.select("event_type", (F.abs(c("a") - c("e")) <= 0.05 * c("e") + 2).alias("users_near"), (F.abs(c("m") - c("x")) <= 0.05 * c("s")).alias("median_near"))


@query("agg_bitmap_count", o.chain(PRICE, "SELECT filter_id, count(*) AS cells FROM ones GROUP BY 1"))
def agg_bitmap_count(spark, d):
    one = grid_ones(spark, d)
    maps = one.groupBy("filter_id", F.bitmap_bucket_number("pos").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("pos")).alias("bits"))
    return maps.groupBy("filter_id").agg(F.sum(F.bitmap_count("bits")).alias("cells"))


@query("agg_listagg_codes", o.chain(PRICE, "SELECT filter_id, pos // 1600 AS seg, string_agg(CAST(pos % 1600 AS VARCHAR), ',' ORDER BY pos) AS places FROM ones GROUP BY 1, 2"))
def agg_listagg_codes(spark, d):
    rows = grid.segment(grid_ones(spark, d), K, 100)
    return rows.groupBy("filter_id", "seg").agg(F.array_join(F.transform(F.array_sort(F.collect_list("local")), lambda x: x.cast("string")), ",").alias("places"))


@query("agg_regression", "SELECT l_returnflag, round(regr_slope(l_extendedprice, l_quantity), 6) AS slope, round(corr(l_extendedprice, l_quantity), 6) AS r, round(stddev_samp(l_quantity), 6) AS sd FROM lineitem GROUP BY 1")
def agg_regression(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 6).alias("slope"), F.round(F.corr("l_extendedprice", "l_quantity"), 6).alias("r"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"))


# ---- windows, sort, sets

W_SQL = "WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)"


def in_nation():
    return Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")


@query("win_ranking", f"SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 9) AS pr FROM customer {W_SQL}")
def win_ranking(spark, d):
    return load(spark, d, "customer").select("c_custkey", F.row_number().over(in_nation()).alias("rn"), F.rank().over(in_nation()).alias("rk"), F.dense_rank().over(in_nation()).alias("dr"), F.ntile(4).over(in_nation()).alias("nt"), F.round(F.percent_rank().over(in_nation()), 9).alias("pr"))


@query("win_cume_dist", f"SELECT c_custkey, round(cume_dist() OVER w, 9) AS cdf FROM customer {W_SQL}")
def win_cume_dist(spark, d):
    return load(spark, d, "customer").select("c_custkey", F.round(F.cume_dist().over(in_nation()), 9).alias("cdf"))


@query("win_lag_gaps", o.chain({"keys": o.keys("text_length")}, "SELECT k, k - lag(k) OVER w AS before, lead(k) OVER w - k AS after, first_value(k) OVER w AS least FROM keys WINDOW w AS (PARTITION BY filter_id ORDER BY k)"))
def win_lag_gaps(spark, d):
    w = Window.partitionBy("filter_id").orderBy("k")
    return keys(spark, d, "text_length").select("k", (c("k") - F.lag("k").over(w)).alias("before"), (F.lead("k").over(w) - c("k")).alias("after"), F.first("k").over(w).alias("least"))


@query("win_running", "SELECT o_orderkey, CAST(sum(o_custkey) OVER (PARTITION BY o_orderstatus ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS upto, CAST(sum(o_custkey) OVER (PARTITION BY o_orderstatus ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS three FROM orders")
def win_running(spark, d):
    w = Window.partitionBy("o_orderstatus").orderBy("o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", F.sum("o_custkey").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("upto"), F.sum("o_custkey").over(w.rowsBetween(-2, 0)).alias("three"))


@query("win_range_frame", "SELECT doc_id, count(*) OVER (PARTITION BY lang ORDER BY n_chars RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING) AS near FROM documents")
def win_range_frame(spark, d):
    return load(spark, d, "documents").select("doc_id", F.count(F.lit(1)).over(Window.partitionBy("lang").orderBy("n_chars").rangeBetween(-50, 50)).alias("near"))


@query("sort_topk_gaps", o.chain({"keys": o.keys("price"), "g": "SELECT k, k - lag(k) OVER (ORDER BY k) AS gap FROM keys"}, "SELECT k, gap FROM g WHERE gap IS NOT NULL ORDER BY gap DESC, k LIMIT 20"))
def sort_topk_gaps(spark, d):
    w = Window.partitionBy("filter_id").orderBy("k")
    return keys(spark, d, "price").select("k", (c("k") - F.lag("k").over(w)).alias("gap")).where("gap is not null").orderBy(F.desc("gap"), "k").limit(20)


SETS = {"set_union": ("UNION ALL", DataFrame.unionByName), "set_intersect": ("INTERSECT", DataFrame.intersect), "set_except": ("EXCEPT", DataFrame.subtract)}
for _n, (_sql, _op) in SETS.items():
    query(_n, f"SELECT l_partkey AS k FROM lineitem WHERE l_returnflag = 'R' {_sql} SELECT l_partkey FROM lineitem WHERE l_linestatus = 'O'")(
        lambda spark, d, op=_op: op(load(spark, d, "lineitem").where("l_returnflag = 'R'").select(c("l_partkey").alias("k")), load(spark, d, "lineitem").where("l_linestatus = 'O'").select(c("l_partkey").alias("k"))))


# ---- functions

@query("fn_math", "SELECT o_orderkey, floor(o_totalprice / 7)::BIGINT AS f, round(log2(o_totalprice), 6) AS l, least(o_orderkey, 100) AS a, greatest(o_orderkey, 100) AS b, o_orderkey // 7 AS q, o_orderkey % 7 AS r FROM orders")
def fn_math(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.floor(c("o_totalprice") / 7).alias("f"), F.round(F.log2("o_totalprice"), 6).alias("l"), F.least("o_orderkey", F.lit(100)).alias("a"), F.greatest("o_orderkey", F.lit(100)).alias("b"), F.expr("o_orderkey div 7").alias("q"), F.pmod("o_orderkey", F.lit(7)).alias("r"))


@query("fn_bits", "SELECT o_orderkey, o_orderkey << 3 AS l, o_orderkey >> 2 AS r, o_orderkey & 255 AS a, xor(o_orderkey, 85) AS x, CAST(bit_count(o_orderkey) AS INT) AS n, bin(o_orderkey) AS b FROM orders")
def fn_bits(spark, d):
    k = c("o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", F.shiftleft(k, 3).alias("l"), F.shiftright(k, 2).alias("r"), k.bitwiseAND(255).alias("a"), k.bitwiseXOR(85).alias("x"), F.bit_count(k).alias("n"), F.bin(k).alias("b"))


@query("fn_datetime", "SELECT event_id, epoch_us(ts) AS micros, CAST(CAST(date_trunc('month', ts) AS DATE) AS VARCHAR) AS month, CAST(CAST(ts + INTERVAL 36 HOUR AS DATE) AS VARCHAR) AS later FROM events")
def fn_datetime(spark, d):
    return load(spark, d, "events").select("event_id", F.unix_micros(c("ts").cast("timestamp")).alias("micros"), F.date_trunc("month", "ts").cast("date").cast("string").alias("month"), (c("ts") + F.expr("INTERVAL 36 HOURS")).cast("date").cast("string").alias("later"))


@query("fn_string", "SELECT o_orderkey, repeat('1', CAST(o_orderkey % 5 AS INT)) || '0' || lpad(bin(o_orderkey % 16), 4, '0') AS code, length(o_orderpriority) AS n, substr(o_orderpriority, 3, 4) AS s FROM orders")
def fn_string(spark, d):
    code = F.concat(F.repeat(F.lit("1"), (c("o_orderkey") % 5).cast("int")), F.lit("0"), F.lpad(F.bin(c("o_orderkey") % 16), 4, "0"))
    return load(spark, d, "orders").select("o_orderkey", code.alias("code"), F.length("o_orderpriority").cast("long").alias("n"), F.substring("o_orderpriority", 3, 4).alias("s"))


@query("fn_array", "SELECT o_orderkey, CAST(list_sum(list_transform(range(0, o_orderkey % 6 + 1), lambda x: x * x)) AS BIGINT) AS squares, CAST(len(list_filter(range(0, o_orderkey % 6 + 1), lambda x: x % 2 = 0)) AS INT) AS even FROM orders")
def fn_array(spark, d):
    xs = F.sequence(F.lit(0).cast("long"), c("o_orderkey") % 6)
    return load(spark, d, "orders").select("o_orderkey", F.aggregate(F.transform(xs, lambda x: x * x), F.lit(0).cast("long"), lambda a, x: a + x).alias("squares"), F.size(F.filter(xs, lambda x: x % 2 == 0)).alias("even"))


@query("fn_map", "SELECT c_mktsegment, CAST(sum(CASE WHEN c_nationkey % 2 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS even, count(*) AS n FROM customer GROUP BY 1")
def fn_map(spark, d):
    rows = load(spark, d, "customer").groupBy("c_mktsegment", (c("c_nationkey") % 2).alias("parity")).agg(F.count(F.lit(1)).alias("n"))
    rows = rows.groupBy("c_mktsegment").agg(F.map_from_entries(F.collect_list(F.struct("parity", "n"))).alias("m"))
    return rows.select("c_mktsegment", F.coalesce(F.element_at("m", 0), F.lit(0)).alias("even"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("n"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, d):
    return load(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("fn_struct", o.chain({"keys": o.keys("price"), "ranked": o.ranked(), "pieces": o.pieces(1000)}, "SELECT filter_id, piece, x0, c0 FROM pieces"))
def fn_struct(spark, d):
    rows = model.fit_spline(model.rank_keys(keys(spark, d, "price")), 1000)
    rows = rows.groupBy("filter_id").agg(F.array_sort(F.collect_list(F.struct("piece", "x0", "c0"))).alias("p"))
    return rows.select("filter_id", F.inline("p"))


# ---- user-defined functions

@query("udaf_build_filter", o.chain(PRICE_PROBE, "SELECT qid, maybe FROM answers"))
def udaf_build_filter(spark, d):
    """Keys to one packed filter as a grouped aggregate; for groups of bounded size."""
    import numpy as np

    from ..functions import codec

    @F.pandas_udf("binary")
    def build(k: pd.Series) -> bytes:
        x = np.unique(k.to_numpy())
        n = len(x)
        rank = np.unique(np.append(np.arange(0, n, S), n - 1))
        kx = x[rank]
        pos = np.empty(n, np.int64)
        for at in range(0, n, 1 << 20):  # cells by slices, so that a large group needs few arrays of its size
            own = np.arange(at, min(at + (1 << 20), n))
            j = np.minimum(own // S, max(0, len(rank) - 2))
            j1 = np.minimum(j + 1, len(rank) - 1)
            pos[own] = codec.exact_cells(x[own], kx[j], kx[j1], rank[j], rank[j1], K)
        pos = np.unique(pos)
        seg, sizes = np.unique(pos // (K * 100), return_counts=True)
        upto, payloads = np.append(0, np.cumsum(sizes)), []
        for at in range(0, len(seg), 1 << 12):
            ones = pos[upto[at] : upto[min(at + (1 << 12), len(seg))]]
            payloads += codec.encode("golomb", ones % (K * 100), sizes[at : at + (1 << 12)], K, 100)[0]
        p = {"piece": np.arange(max(1, len(rank) - 1)), "x0": kx[:-1] if n > 1 else kx, "x1": kx[1:] if n > 1 else kx, "c0": rank[:-1] if n > 1 else rank, "c1": rank[1:] if n > 1 else rank, "n": np.array([n])}
        return pack_filter(Settings(K, keys_per_piece=S), p, {"seg": seg, "ones": sizes, "payload": payloads})

    ks, qs = keys(spark, d, "price").select("filter_id", "k"), price_queries(spark, d)
    shared = probe.broadcast_filters(ks.groupBy("filter_id").agg(build("k").alias("packed")), spark)
    if shared is None:
        return probe.probe(price(spark, d), qs, "segment").select("qid", "maybe")
    return qs.select("qid", probe.might_by_name(shared)("filter_id", "p", "q").alias("maybe"))


@query("udtf_decode", o.chain(PRICE, "SELECT pos FROM ones"))
def udtf_decode(spark, d):
    """A packed filter to its cells as a table function."""

    @F.udtf(returnType="pos: bigint")
    class DecodeFilter:
        def eval(self, data):
            for pos in PackedFilter(bytes(data)).ones.tolist():
                yield (pos,)

    spark.udtf.register("grid_decode", DecodeFilter)
    packed(price(spark, d)).createOrReplaceTempView("gridsieve_packed_price")
    return spark.sql("SELECT t.pos FROM gridsieve_packed_price, LATERAL grid_decode(packed) t")


@query("udtf_dyadic", "WITH q AS (SELECT o_orderkey AS qid, o_custkey AS p, o_custkey + o_orderkey % 40 AS q FROM orders), c AS (SELECT qid, p, q, j, unnest(range(p >> j::INT, (q >> j::INT) + 1)) AS x FROM q, range(0, 5) r(j)), i AS (SELECT * FROM c WHERE (x << j::INT) >= p AND ((x + 1) << j::INT) - 1 <= q) SELECT qid, CAST(j AS INT) AS level, CAST(x AS BIGINT) AS v FROM i WHERE j = 4 OR NOT ((x // 2) << (j + 1)::INT >= p AND ((x // 2 + 1) << (j + 1)::INT) - 1 <= q)")
def udtf_dyadic(spark, d):
    """The dyadic split of a range for every order: largest aligned pieces, at most two a level below the top."""
    rows = load(spark, d, "orders").select(c("o_orderkey").alias("qid"), c("o_custkey").alias("p"), (c("o_custkey") + c("o_orderkey") % 40).alias("q"))
    return bloom_ladder.cover(rows, 5).select("qid", "level", "v")


@query("sql_surface", o.chain(PRICE_PROBE, "SELECT width, count(*) FILTER (maybe) AS hits FROM answers GROUP BY 1"))
def sql_surface(spark, d):
    f, qs = price(spark, d).stored(), price_queries(spark, d)
    if not probe.register(spark, packed(f)):
        return probe.probe(f, qs, "segment").groupBy("width").agg(F.count_if("maybe").alias("hits"))
    qs.createOrReplaceTempView("gridsieve_ranges")
    return spark.sql("SELECT width, count_if(grid_maybe(filter_id, p, q)) AS hits FROM gridsieve_ranges WHERE filter_id = :name GROUP BY width", args={"name": "price"})
