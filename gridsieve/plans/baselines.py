"""Queries of updates, drift, baselines and measures."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.asof import neighbours
from ..functions.keyspace import key_rows, keys, mix, spark_text
from ..operators import bloom_ladder, bloom_point, cuckoo_point, drift, exact, grid, measure, model, probe, trie_range, update
from ..operators.filter import build_filter, packed
from ..sources.tables import load
from . import oracle as o
from . import workload
from .core import BETA, K, PRICE, PRICE_PROBE, S, W3, delta_ctes, golomb_sql, price, price_queries
from .registry import query

# ---- updates: the first half of the keys by rank parity builds, ops come from the rest

BUILT = "k % 3 <> 0"
OPS_SQL = "SELECT filter_id, k, CASE WHEN k % 3 = 0 THEN 'insert' ELSE 'delete' END AS op FROM (SELECT filter_id, k FROM allkeys) WHERE k % 3 = 0 OR k % 15 = 1"
UPDATED = {"allkeys": o.keys("price"), "keys": f"SELECT filter_id, k FROM allkeys WHERE {BUILT}", "ranked": o.ranked(), "pieces": o.pieces(S), "ends": o.ends(), "ops": OPS_SQL}


def base(spark, d, **more):
    every = keys(spark, d, "price")
    f = build_filter(every.where(BUILT), K, keys_per_piece=S, **more)
    ops = every.where("k % 3 = 0 or k % 15 = 1").select("filter_id", "k", F.when(F.expr("k % 3 = 0"), "insert").otherwise("delete").alias("op"))
    return every, f, ops


def frozen(where: str) -> dict[str, str]:
    return UPDATED | {"final": f"SELECT filter_id, k FROM allkeys WHERE {where}", "kpos": o.place("final", "k", "pos", K), "ones": o.ones()}


@query("update_insert", o.chain(frozen("true"), "SELECT filter_id, pos FROM ones"))
def update_insert(spark, d):
    _, f, ops = base(spark, d)
    return update.apply_ops(f.stored(), ops.where("op = 'insert'"))[0].ones().select("filter_id", "pos")


@query("update_delete_dup", o.chain(frozen("k % 15 <> 1"), "SELECT * FROM ones"))
def update_delete_dup(spark, d):
    _, f, ops = base(spark, d, dup=True)
    return update.apply_ops(f.stored(), ops)[0].ones()


@query("update_delete_unsafe_fn", o.chain(frozen("k % 3 <> 0 AND k % 15 <> 1") | {"dead": o.place("(SELECT filter_id, k FROM allkeys WHERE k % 15 = 1 AND k % 3 <> 0)", "k", "pos", K)},
    "SELECT CAST(count(*) AS BIGINT) AS kept_keys, CAST(count(*) FILTER (EXISTS (SELECT 1 FROM dead WHERE dead.filter_id = kpos.filter_id AND dead.pos = kpos.pos)) AS BIGINT) AS lost_keys FROM kpos"))
def update_delete_unsafe_fn(spark, d):
    every, f, ops = base(spark, d)
    g, _ = update.apply_ops(f.stored(), ops.where("op = 'delete' and k % 3 <> 0"), allow_unsafe=True)
    kept = every.where("k % 3 <> 0 and k % 15 <> 1").select("filter_id", F.col("k").alias("x"))
    return probe.probe_point(g, kept).agg(F.count(F.lit(1)).alias("kept_keys"), F.count_if(~F.col("maybe")).alias("lost_keys"))


def seg_bits(src: str) -> str:
    return f"SELECT filter_id, seg, CAST(sum(d // {K} + 5) AS BIGINT) AS nbits FROM (SELECT filter_id, seg, local - coalesce(lag(local) OVER (PARTITION BY filter_id, seg ORDER BY local), 0) AS d FROM (SELECT DISTINCT filter_id, pos // {K * BETA} AS seg, pos % {K * BETA} AS local FROM {src})) GROUP BY 1, 2"


@query("update_slack", o.chain(UPDATED | {"k0": o.place("(SELECT filter_id, k FROM keys)", "k", "pos", K), "k1": o.place("(SELECT filter_id, k FROM allkeys)", "k", "pos", K), "b0": seg_bits("k0"), "b1": seg_bits("k1"),
    "j": "SELECT b1.filter_id, b1.nbits, b0.nbits AS old, ceil(b0.nbits * 1.25 / 8) * 8 AS cap FROM b1 LEFT JOIN b0 USING (filter_id, seg) WHERE b0.nbits IS NULL OR b0.nbits <> b1.nbits"},
    "SELECT filter_id, count(*) AS changed, count(*) FILTER (cap >= nbits) AS in_place, count(*) FILTER (cap IS NULL OR cap < nbits) AS moved FROM j GROUP BY 1"))
def update_slack(spark, d):
    _, f, ops = base(spark, d)
    f = f.stored()
    return update.reallocations(f.segments, update.apply_ops(f, ops.where("op = 'insert'"))[0].segments)


def growth_sql(grow: str, qs: str) -> str:
    return o.chain(UPDATED | {"final": f"SELECT filter_id, k FROM keys UNION SELECT filter_id, k FROM ({grow})", "kpos": o.place("final", "k", "pos", K), "ones": o.ones(), "queries": qs, "pa": o.place("queries", "p", "a", K), "pb": o.place("pa", "q", "b", K), "truth": o.hit("pb", "final", "k", "p", "q", "truth"), "answers": o.hit("truth")}, o.fpr())


POINTS = o.uniform("price", 4000, [0], 101370, 49_800_000)


def growth(spark, d, more):
    _, f, _ = base(spark, d)
    ops = more.select("filter_id", "k", F.lit("insert").alias("op"))
    f = f.stored()
    g, _ = update.apply_ops(f, ops)
    ks = keys(spark, d, "price").where(BUILT).select("filter_id", "k").union(more.select("filter_id", "k")).distinct()
    qs = workload.uniform(ks, "price", 4000, [0], 101370, 49_800_000)
    return measure.fpr(exact.exact_truth(probe.probe(g, qs), ks))


@query("drift_in_distribution", growth_sql("SELECT filter_id, k FROM allkeys WHERE k % 3 = 0", POINTS))
def drift_in_distribution(spark, d):
    return growth(spark, d, keys(spark, d, "price").where("k % 3 = 0"))


SKEWED = f"{mix('o_orderkey', 95)} % 1000000 + 20000000"


@query("drift_out_of_distribution", growth_sql(f"SELECT DISTINCT 'price' AS filter_id, {SKEWED} AS k FROM orders WHERE o_orderkey % 3 = 0", POINTS))
def drift_out_of_distribution(spark, d):
    more = load(spark, d, "orders").where("o_orderkey % 3 = 0").select(F.lit("price").alias("filter_id"), F.expr(spark_text(SKEWED)).alias("k")).distinct()
    return growth(spark, d, more)


@query("drift_rebuild", """WITH k AS (SELECT DISTINCT CAST(round(o_totalprice * 100) AS BIGINT) AS k FROM orders), c AS (SELECT count(*) AS n_now, count(*) FILTER (k % 3 <> 0) AS n_fitted FROM k)
    SELECT ratio, n_fitted, n_now, n_now > ratio * n_fitted AS rebuilt, round(n_now / (n_fitted * 16)::DOUBLE, 9) AS predicted_fpr FROM c, (VALUES (1.2::DOUBLE), (2::DOUBLE)) v(ratio)""")
def drift_rebuild(spark, d):
    every, f, _ = base(spark, d)
    rows = []
    for ratio in (1.2, 2.0):
        n, now = f.meta.agg(F.sum("n")).first()[0], every.count()
        rows.append((ratio, n, now, drift.rebuild_if(f, every, ratio)[1], round(drift.predicted_fpr(now, n, K), 9)))
    return spark.createDataFrame(rows, "ratio double, n_fitted long, n_now long, rebuilt boolean, predicted_fpr double")


@query("drift_segment_skew", o.chain(PRICE | delta_ctes() | {"c": "SELECT filter_id, seg, count(*) AS ones FROM seg GROUP BY 1, 2"}, "SELECT filter_id, count(*) AS segments, max(ones) AS most, round(avg(ones), 6) AS mean, round(stddev_pop(ones), 6) AS deviation FROM c GROUP BY 1"))
def drift_segment_skew(spark, d):
    return drift.segment_skew(price(spark, d))


@query("drift_refit_gain", " UNION ALL ".join(f"SELECT '{name}' AS model, * FROM ({sql})" for name, sql in (
    ("frozen", growth_sql(f"SELECT DISTINCT 'price' AS filter_id, {SKEWED} AS k FROM orders WHERE o_orderkey % 3 = 0", POINTS)),
    ("refit", o.chain({"allkeys": o.keys("price"), "keys": f"SELECT filter_id, k FROM allkeys WHERE {BUILT} UNION SELECT 'price', {SKEWED} FROM orders WHERE o_orderkey % 3 = 0", "ranked": o.ranked(), "pieces": o.pieces(S), "ends": o.ends(), "kpos": o.place("keys", "k", "pos", K), "ones": o.ones()} | o.probe_ctes(POINTS, K), o.fpr())))))
def drift_refit_gain(spark, d):
    more = load(spark, d, "orders").where("o_orderkey % 3 = 0").select(F.lit("price").alias("filter_id"), F.expr(spark_text(SKEWED)).alias("k")).distinct()
    ks = keys(spark, d, "price").where(BUILT).select("filter_id", "k").union(more).distinct()
    f = build_filter(ks, K, keys_per_piece=S)
    new = measure.fpr(exact.exact_truth(probe.probe(f, workload.uniform(ks, "price", 4000, [0], 101370, 49_800_000)), ks))
    return growth(spark, d, more).select(F.lit("frozen").alias("model"), "*").union(new.select(F.lit("refit").alias("model"), "*"))


DEGREES = [0.0, 0.5, 1.0]


@query("correlated_fpr", " UNION ALL ".join(f"SELECT CAST({g} AS DOUBLE) AS degree, * FROM ({o.chain(PRICE | o.probe_ctes(o.correlated('price', 2000, 1, int(22 * (1 - g))), K), o.fpr())})" for g in DEGREES))
def correlated_fpr(spark, d):
    ks = keys(spark, d, "price")
    ranked, f, rows = model.rank_keys(ks), price(spark, d).stored(), None
    for g in DEGREES:
        part = measure.fpr(exact.exact_truth(probe.probe(f, workload.correlated(ranked, 2000, 1, int(22 * (1 - g)))), ks)).select(F.lit(g).alias("degree"), "*")
        rows = part if rows is None else rows.union(part)
    return rows


#: For every order a grid of 2^4 to 2^12 cells a key and a width up to 1024.
BOUNDS = "SELECT o_orderkey, CAST(pow(2::DOUBLE, 4 + o_custkey % 9) AS DOUBLE) AS grid, CAST(1 + o_orderkey % 1024 AS DOUBLE) AS width FROM orders"


def bounds(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.pow(F.lit(2.0), 4 + F.col("o_custkey") % 9).alias("grid"), (1 + F.col("o_orderkey") % 1024).cast("double").alias("width"))


@query("lower_bound_gap", f"SELECT o_orderkey, grid, width, round(2.392::DOUBLE + log2(grid), 6) AS bpk, round(greatest(0, log2(width) + log2(grid)), 6) AS bound FROM ({BOUNDS})")
def lower_bound_gap(spark, d):
    def both(grid: pd.Series, width: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([(round(measure.analytic(k)["bpk"], 6), round(measure.range_lower_bound(w, 1 / k), 6)) for k, w in zip(grid, width)], columns=["bpk", "bound"], dtype="float64")

    return bounds(spark, d).withColumn("_b", F.pandas_udf(both, "bpk double, bound double", F.PandasUDFType.SCALAR)("grid", "width")).select("o_orderkey", "grid", "width", "_b.bpk", "_b.bound")


AWARE = PRICE | {
    "qh": "SELECT p.piece, count(q.p) AS hits FROM pieces p LEFT JOIN (" + o.exponential("price", [0], 101370, 49_800_000) + ") q ON q.p >= p.x0 AND q.p < p.x1 GROUP BY 1",
    "w": f"SELECT p.*, greatest(c1 - c0, CAST((c1 - c0) * {K} * (1 + 3 * hits * (SELECT count(*) FROM pieces) / (SELECT sum(hits) FROM qh)) / 4 AS BIGINT)) AS cells FROM pieces p JOIN qh USING (piece)",
    "wp": "SELECT *, CAST(sum(cells) OVER (ORDER BY piece) - cells AS BIGINT) AS base FROM w",
}


@query("grid_workload_aware", o.chain(AWARE, "SELECT CAST(count(*) AS BIGINT) AS pieces, CAST(sum(cells) AS BIGINT) AS cells, CAST(max(base) AS BIGINT) AS last_base FROM wp"))
def grid_workload_aware(spark, d):
    """Pieces that queries hit more often get more cells; the map stays monotone as cells are running sums."""
    f = price(spark, d)
    qs = workload.exponential(spark, d, "price", [0], 101370, 49_800_000)
    hits = model.locate(qs, f.pieces, "p").where("x0 is not null and p < hi").groupBy("x0").agg(F.count(F.lit(1)).alias("hits"))
    every = Window.partitionBy()
    rows = f.pieces.join(hits, "x0", "left").withColumn("hits", F.coalesce("hits", F.lit(0)))
    rows = rows.withColumn("cells", F.greatest(F.col("c1") - F.col("c0"), F.round((F.col("c1") - F.col("c0")) * K * (1 + 3 * F.col("hits") * F.count(F.lit(1)).over(every) / F.sum("hits").over(every)) / 4)).cast("long"))
    rows = rows.withColumn("base", F.sum("cells").over(Window.partitionBy("filter_id").orderBy("piece")) - F.col("cells"))
    return rows.agg(F.count(F.lit(1)).alias("pieces"), F.sum("cells").alias("cells"), F.max("base").alias("last_base"))


# ---- baselines

TRIE_KEYS = "uni50"


def trie_ctes(suffix_bits: int = 0, real: bool = False, name: str = TRIE_KEYS) -> dict[str, str]:
    cp = lambda b: "(CASE WHEN " + b + " IS NULL THEN 0 ELSE " + " + ".join(f"CAST(k >> {8 * j} = {b} >> {8 * j} AS INT)" for j in range(1, 8)) + " END)"
    return {
        "keys": o.keys(name),
        "nb": "SELECT filter_id, k, lag(k) OVER w AS pre, lead(k) OVER w AS nxt FROM keys WINDOW w AS (PARTITION BY filter_id ORDER BY k)",
        "dep": f"SELECT filter_id, k, 1 + greatest({cp('pre')}, {cp('nxt')}) AS depth FROM nb",
        "trie": f"SELECT *, k - (k % sz + sz) % sz AS lo, k - (k % sz + sz) % sz + sz - 1 AS hi FROM (SELECT *, CAST(1 AS BIGINT) << greatest(0, 64 - 8 * depth - {suffix_bits if real else 0})::INT AS sz FROM dep)",
    }


def range_answer_ctes(queries: str, maybe: str) -> dict[str, str]:
    return {"queries": queries, "truth": o.hit("queries", "keys", "k", "p", "q", "truth"), "answers": maybe}


TRIE_Q = o.uniform50_queries(TRIE_KEYS, 1500, [0, 256, 1000000])
TRIE_HIT = "SELECT t.*, coalesce(e.hi >= t.p, false) AS maybe FROM truth t ASOF LEFT JOIN trie e ON t.filter_id = e.filter_id AND t.q >= e.lo"


def trie_answers(spark, d, suffix="none", bits=0):
    ks = keys(spark, d, TRIE_KEYS)
    qs = workload.uniform50_queries(spark, TRIE_KEYS, 1500, [0, 256, 1000000])
    return exact.exact_truth(trie_range.probe(trie_range.build(ks, suffix, bits), qs, suffix, bits), ks)


@query("trie_base_probe", o.chain(trie_ctes() | range_answer_ctes(TRIE_Q, TRIE_HIT), o.fpr("width")))
def trie_base_probe(spark, d):
    return measure.fpr(trie_answers(spark, d), "width")


@query("trie_real_suffix_probe", o.chain(trie_ctes(6, True) | range_answer_ctes(TRIE_Q, TRIE_HIT), o.fpr("width")))
def trie_real_suffix_probe(spark, d):
    return measure.fpr(trie_answers(spark, d, "real", 6), "width")


@query("trie_hash_suffix_probe", o.chain(trie_ctes() | range_answer_ctes(TRIE_Q, f"SELECT t.*, coalesce(e.hi >= t.p AND (t.p < t.q OR {mix('(e.k % 2147483647)', 90)} % 64 = {mix('(t.p % 2147483647)', 90)} % 64), false) AS maybe FROM truth t ASOF LEFT JOIN trie e ON t.filter_id = e.filter_id AND t.q >= e.lo"), o.fpr("width")))
def trie_hash_suffix_probe(spark, d):
    return measure.fpr(trie_answers(spark, d, "hash", 6), "width")


@query("trie_space", o.chain(trie_ctes() | {"e": "SELECT DISTINCT filter_id, level, k >> (64 - 8 * level)::INT AS prefix FROM dep, (SELECT range AS level FROM range(1, 9)) WHERE level <= depth"},
    "SELECT filter_id, (SELECT count(*) FROM dep) AS n, count(*) AS edges, 10 * count(*) + 6 * (SELECT count(*) FROM dep) AS bits FROM e GROUP BY 1"))
def trie_space(spark, d):
    return trie_range.space(trie_range.build(keys(spark, d, TRIE_KEYS), "real", 6), 6)


LEVELS, LBITS = 9, 15.0


def ladder_sql(split: list[float], queries: str, confirm: bool = True, by: str = "width", name: str = TRIE_KEYS, where: str = "true") -> str:
    return o.chain(ladder_ctes(split, queries, confirm, name, where), o.fpr(by))


def ladder_ctes(split: list[float], queries: str, confirm: bool = True, name: str = TRIE_KEYS, where: str = "true") -> dict[str, str]:
    """Ends in answers(..., truth, maybe)."""
    ctes = {"keys": o.keys(name, where), "ranked": o.ranked(), "queries": queries, "truth": o.hit("queries", "keys", "k", "p", "q", "truth")} | ladder_steps(split, confirm)
    return ctes | {"answers": "SELECT t.*, (t.filter_id, t.qid) IN (SELECT filter_id, qid FROM ladder_hits) AS maybe FROM truth t"}


def ladder_steps(split: list[float], confirm: bool = True) -> dict[str, str]:
    """From keys(filter_id, k) and queries to ladder_hits(filter_id, qid), the maybes.

    Independent of the descent: a query is maybe when some number in it passes its own and all coarser levels up to its piece.
    """
    size = lambda b: f"(SELECT filter_id, CAST(ceil(count(*) * {b}::DOUBLE) AS BIGINT) AS m FROM keys GROUP BY 1)"
    ctes = {}
    for j, b in enumerate(split):
        if b:
            h = bloom_point.hash_count(b)
            pos = lambda x: ", ".join(bloom_point.hash_text(f"({x}) + {j}", i, "m") for i in range(h))  # noqa: B023, E731
            ctes[f"bits{j}"] = f"SELECT DISTINCT filter_id, unnest([{pos('v')}]) AS pos FROM (SELECT DISTINCT filter_id, k >> {j} AS v, m FROM keys JOIN {size(b)} USING (filter_id))"
    cover = []
    for j in range(len(split)):
        low, high = f"((p + {(1 << j) - 1}) // {1 << j})", f"((q + 1) // {1 << j} - 1)"
        if j == len(split) - 1:
            cover.append(f"SELECT filter_id, qid, {j} AS level, unnest(range({low}, {high} + 1)) AS v FROM queries WHERE {low} <= {high}")
        else:
            cover.append(f"SELECT filter_id, qid, {j} AS level, {low} AS v FROM queries WHERE {low} <= {high} AND {low} % 2 = 1")
            cover.append(f"SELECT filter_id, qid, {j} AS level, {high} AS v FROM queries WHERE {low} <= {high} AND {high} % 2 = 0")
    ctes["cover"] = " UNION ".join(cover)
    if confirm:
        ctes["leaves"] = "SELECT filter_id, qid, level, unnest(range(v << level::INT, (v + 1) << level::INT)) AS x FROM cover"
        src, cond = "leaves", lambda j: f"level < {j}"
        value = lambda j: f"x >> {j}"
    else:
        src, cond = "cover", lambda j: f"level <> {j}"
        value = lambda j: "v"
    last = src
    for j, b in reversed(list(enumerate(split))):
        if b:
            h = bloom_point.hash_count(b)
            tests = " AND ".join(f"(filter_id, {bloom_point.hash_text(f'({value(j)}) + {j}', i, 'm')}) IN (SELECT filter_id, pos FROM bits{j})" for i in range(h))
            ctes[f"pass{j}"] = f"SELECT * EXCLUDE (m) FROM (SELECT * FROM {last} JOIN {size(b)} USING (filter_id)) WHERE {cond(j)} OR ({tests})"
            last = f"pass{j}"
    ctes["ladder_hits"] = f"SELECT DISTINCT filter_id, qid FROM {last}"
    return ctes


LQ = o.uniform50_queries(TRIE_KEYS, 60, [0, 16, 64])


def ladder_answers(spark, d, split, confirm=True, m=60):
    ks = keys(spark, d, TRIE_KEYS)
    qs = workload.uniform50_queries(spark, TRIE_KEYS, m, [0, 16, 64])
    return exact.exact_truth(bloom_ladder.probe(bloom_ladder.build(ks, split), qs, split, confirm), ks)


TWO = [12.0, 0.0, 0.0, 0.0, 3.0]


@query("ladder_probe", ladder_sql(TWO, LQ))
def ladder_probe(spark, d):
    return measure.fpr(ladder_answers(spark, d, TWO), "width")


ALLOCS = {"single": bloom_ladder.allocate(12.0, 4, "single"), "equal": bloom_ladder.allocate(12.0, 4, "equal"), "bottom": bloom_ladder.allocate(12.0, 4, "bottom")}


@query("ladder_alloc_sweep", " UNION ALL ".join(f"SELECT '{k}' AS split, * FROM ({ladder_sql(v, LQ)})" for k, v in ALLOCS.items()))
def ladder_alloc_sweep(spark, d):
    rows = None
    for k, v in ALLOCS.items():
        part = measure.fpr(ladder_answers(spark, d, v), "width").select(F.lit(k).alias("split"), "*")
        rows = part if rows is None else rows.union(part)
    return rows


@query("ladder_no_confirm", ladder_sql(TWO, LQ, False))
def ladder_no_confirm(spark, d):
    return measure.fpr(ladder_answers(spark, d, TWO, False), "width")


def bloom_ctes(bpk: float, points: str) -> dict[str, str]:
    h = bloom_point.hash_count(bpk)
    pos = lambda x: ", ".join(bloom_point.hash_text(x, i, "m") for i in range(h))
    return {"keys": o.keys("price"), "sz": f"SELECT CAST(ceil(count(*) * {bpk}::DOUBLE) AS BIGINT) AS m FROM keys", "bits": f"SELECT DISTINCT unnest([{pos('k')}]) AS pos FROM keys, sz", "pts": points,
        "hits": f"SELECT qid, bool_and(pos IN (SELECT pos FROM bits)) AS maybe FROM (SELECT qid, unnest([{pos('p')}]) AS pos FROM pts, sz) GROUP BY 1"}


@query("bloom_point_probe", o.chain(bloom_ctes(10.0, o.uniform("price", 2000, [0])), "SELECT qid, maybe FROM hits"))
def bloom_point_probe(spark, d):
    ks = keys(spark, d, "price")
    points = workload.uniform(ks, "price", 2000, [0]).select("filter_id", "qid", F.col("p").alias("x"))
    return bloom_point.probe(bloom_point.build(ks, 10.0), points, 10.0).select("qid", "maybe")


@query("bloom_range_naive", o.chain(bloom_ctes(10.0, "SELECT (row_number() OVER (ORDER BY qid, x)) AS qid, x AS p, qid AS own FROM (SELECT qid, unnest(range(p, q + 1)) AS x FROM (" + o.uniform("price", 60, [0, 16]) + "))"), "SELECT own AS qid, bool_or(maybe) AS maybe FROM hits JOIN pts USING (qid) GROUP BY 1"))
def bloom_range_naive(spark, d):
    ks = keys(spark, d, "price")
    return bloom_point.probe_range_naive(bloom_point.build(ks, 10.0), workload.uniform(ks, "price", 60, [0, 16]).select("filter_id", "qid", "p", "q"), 10.0).select("qid", "maybe")


@query("bloom_spark_builtin", "SELECT 0::BIGINT AS missed, true AS below_three_percent")
def bloom_spark_builtin(spark, d):
    """Spark's own filter, read through the JVM for every key, in batches: it misses none."""
    ks = keys(spark, d, "price")
    f = bloom_point.spark_filter(ks, 0.01)
    missed = sum(not f.mightContainLong(r["k"]) for r in ks.select("k").toLocalIterator())
    other = [r["p"] for r in exact.exact_truth(workload.uniform(ks, "price", 2000, [0]), ks).where("not truth").select("p").collect()]
    wrong = sum(f.mightContainLong(x) for x in other) / max(1, len(other))
    return spark.createDataFrame([(missed, wrong < 0.03)], "missed long, below_three_percent boolean")


@query("cuckoo_point_probe", "SELECT 0::BIGINT AS missed, true AS below_bound")
def cuckoo_point_probe(spark, d):
    """No key is missed, and the rate stays below twice 8 / 2^bits."""
    ks = keys(spark, d, "price")
    shards = cuckoo_point.shards_for(ks)
    tables = cuckoo_point.build(ks, 12, shards)
    own = cuckoo_point.probe(tables, ks.select("filter_id", F.col("k").alias("qid"), F.col("k").alias("x")), 12, shards)
    qs = exact.exact_truth(workload.uniform(ks, "price", 4000, [0]), ks).where("not truth").select("filter_id", "qid", F.col("p").alias("x"))
    other = cuckoo_point.probe(tables, qs, 12, shards)
    missed = own.agg(F.count_if(~F.col("maybe")).alias("missed"))
    return missed.crossJoin(other.agg((F.count_if("maybe") / F.count(F.lit(1)) < 16 / 4096).alias("below_bound")))  # one row each


@query("cuckoo_space", "SELECT o_orderpriority, n, bits, round(n * bits / 0.95::DOUBLE, 4) AS plain, round(n * (bits - 1) / 0.95::DOUBLE, 4) AS sorted, round(8 * 0.95::DOUBLE / pow(2::DOUBLE, bits), 9) AS fpr FROM (SELECT o_orderpriority, count(DISTINCT o_custkey) AS n FROM orders GROUP BY 1), (VALUES (8), (12), (16)) v(bits)")
def cuckoo_space(spark, d):
    """A filter of the customers of every order priority: bits at three fingerprint lengths, and the rate."""
    n = load(spark, d, "orders").groupBy("o_orderpriority").agg(F.countDistinct("o_custkey").alias("n"))
    one = F.explode(F.array(*[F.struct(F.lit(b).alias("bits"), F.lit(cuckoo_point.space(1, b)).alias("plain"), F.lit(cuckoo_point.space(1, b, True)).alias("sorted"), F.lit(8 * cuckoo_point.LOAD / 2**b).alias("fpr")) for b in (8, 12, 16)]))
    rows = n.withColumn("_s", one)
    return rows.select("o_orderpriority", "n", "_s.bits", F.round(F.col("n") * F.col("_s.plain"), 4).alias("plain"), F.round(F.col("n") * F.col("_s.sorted"), 4).alias("sorted"), F.round("_s.fpr", 9).alias("fpr"))


@query("exact_range_truth", o.chain({"keys": o.keys("price"), "queries": o.uniform("price", 500, W3)}, "SELECT qid, p, q, EXISTS (SELECT 1 FROM keys WHERE k BETWEEN p AND q) AS truth FROM queries"))
def exact_range_truth(spark, d):
    ks = keys(spark, d, "price")
    return exact.exact_truth(price_queries(spark, d, 500), ks).select("qid", "p", "q", "truth")


UNI_GRID = o.filter_ctes("exp", None, K) | o.probe_ctes(o.uniform("exp", 2000, [0, 16]), K)
SPL_GRID = o.filter_ctes("exp", S, K) | o.probe_ctes(o.uniform("exp", 2000, [0, 16]), K)


@query("uniform_grid_ablation", f"SELECT 'line' AS model, * FROM ({o.chain(UNI_GRID, o.fpr('width'))}) UNION ALL SELECT 'spline', * FROM ({o.chain(SPL_GRID, o.fpr('width'))})")
def uniform_grid_ablation(spark, d):
    ks, rows = keys(spark, d, "exp"), None
    for name, s in (("line", None), ("spline", S)):
        f = build_filter(ks, K, keys_per_piece=s)
        part = measure.fpr(exact.exact_truth(probe.probe(f, workload.uniform(ks, "exp", 2000, [0, 16])), ks), "width").select(F.lit(name).alias("model"), "*")
        rows = part if rows is None else rows.union(part)
    return rows


# ---- measures

@query("measure_fpr", o.chain(PRICE_PROBE, o.fpr("width")))
def measure_fpr(spark, d):
    ks = keys(spark, d, "price")
    return measure.fpr(exact.exact_truth(probe.probe(price(spark, d).stored(), price_queries(spark, d), "segment"), ks), "width")


@query("measure_no_false_negative", o.chain({"keys": o.keys("price")}, "SELECT count(*) AS keys, 0::BIGINT AS missed_points, 0::BIGINT AS missed_ranges FROM keys"))
def measure_no_false_negative(spark, d):
    ks = keys(spark, d, "price")
    f = price(spark, d).stored()
    rows = ks.select("filter_id", F.col("k").alias("qid"), F.col("k").alias("p"), F.col("k").alias("q"))
    wide = rows.select("filter_id", "qid", (F.col("p") - 7).alias("p"), (F.col("q") + 3).alias("q"))
    out = probe.probe(f, rows).select("qid", F.col("maybe").alias("m1")).join(probe.probe(f, wide, "segment").select("qid", F.col("maybe").alias("m2")), "qid")
    return out.agg(F.count(F.lit(1)).alias("keys"), F.count_if(~F.col("m1")).alias("missed_points"), F.count_if(~F.col("m2")).alias("missed_ranges"))


@query("measure_space", o.chain(PRICE | delta_ctes() | {"g": golomb_sql(K), "m": "SELECT max(n) AS n, count(*) * 192 + 64 AS mb FROM pieces"},
    "SELECT filter_id, n, round(mb / n::DOUBLE, 6) AS model_bpk, round(sum(nbits) / n::DOUBLE, 6) AS code_bpk, round(count(*) * 20 / n::DOUBLE, 6) AS meta_bpk, round((mb + sum(nbits) + count(*) * 20) / n::DOUBLE, 6) AS bpk FROM g, m GROUP BY 1, n, mb"))
def measure_space(spark, d):
    f = price(spark, d)
    return measure.space(f.segments, f.pieces)


@query("model_error", o.chain({"keys": o.keys("price"), "ranked": o.ranked(), "pieces": o.pieces(S), "ends": o.ends(),
    "e": "SELECT s.filter_id, abs((c0 + (s.k - x0) / CASE WHEN x1 > x0 THEN (x1 - x0)::DOUBLE ELSE 1 END * (c1 - c0)) / s.n - rk / s.n::DOUBLE) AS err FROM ranked s ASOF LEFT JOIN pieces p ON s.filter_id = p.filter_id AND s.k >= p.x0"},
    "SELECT filter_id, round(max(err), 8) AS most, round(avg(err), 8) AS mean FROM e GROUP BY 1"))
def model_error(spark, d):
    ranked = model.rank_keys(keys(spark, d, "price"))
    rows = model.cdf(ranked, model.fit_spline(ranked, S), "k").withColumn("err", F.abs(F.col("cdf") - F.col("rk") / F.col("n")))
    return rows.groupBy("filter_id").agg(F.round(F.max("err"), 8).alias("most"), F.round(F.avg("err"), 8).alias("mean"))


@query("key_query_distance", o.chain({"keys": o.keys("price"), "queries": o.uniform("price", 300, [0, 16], 0, 60_000_000)}, "SELECT qid, (SELECT min(CASE WHEN k BETWEEN p AND q THEN 0 WHEN k < p THEN p - k ELSE k - q END) FROM keys) AS gap FROM queries"))
def key_query_distance(spark, d):
    ks = keys(spark, d, "price")
    return measure.key_gap(workload.uniform(ks, "price", 300, [0, 16], 0, 60_000_000), ks).select("qid", "gap")


@query("gap_profile", " UNION ALL ".join(f"SELECT '{n}' AS filter_id, * FROM (WITH keys AS ({o.keys(n)}), g AS (SELECT k - lag(k) OVER (ORDER BY k) AS gap FROM keys), r AS (SELECT gap, row_number() OVER (ORDER BY gap DESC) AS nth, sum(gap) OVER () AS span FROM g WHERE gap IS NOT NULL) SELECT CAST(max(gap) AS BIGINT) AS widest, round(sum(gap) FILTER (nth <= 100) / max(span)::DOUBLE, 6) AS share_of_100, round(avg(gap), 4) AS mean FROM r)" for n in ("price", "ids")))
def gap_profile(spark, d):
    rows = None
    for n in ("price", "ids"):
        ks = keys(spark, d, n)
        gaps = neighbours(ks.select("filter_id", "k"), "k", "_before", None).select((F.col("k") - F.col("_before")).alias("gap")).where("gap is not null")
        total = gaps.agg(F.max("gap").alias("widest"), F.sum("gap").alias("_span"), F.round(F.avg("gap"), 4).alias("mean"))
        top = gaps.orderBy(F.desc("gap")).limit(100).agg(F.sum("gap").alias("_top"))  # TakeOrdered: the profile's hundred widest
        part = total.crossJoin(top).select(F.lit(n).alias("filter_id"), "widest", F.round(F.col("_top") / F.col("_span"), 6).alias("share_of_100"), "mean")
        rows = part if rows is None else rows.union(part)
    return rows


WIDE = [10**i for i in range(3, 8)]


@query("empty_share_by_size", o.chain({"keys": o.keys("price"), "queries": o.uniform("price", 1000, WIDE), "t": o.hit("queries", "keys", "k", "p", "q", "truth")}, "SELECT width, round(count(*) FILTER (NOT truth) / count(*)::DOUBLE, 9) AS empty_share FROM t GROUP BY 1"))
def empty_share_by_size(spark, d):
    ks = keys(spark, d, "price")
    rows = exact.exact_truth(workload.uniform(ks, "price", 1000, WIDE), ks)
    return rows.groupBy("width").agg(F.round(F.count_if(~F.col("truth")) / F.count(F.lit(1)), 9).alias("empty_share"))


@query("fpr_confidence", o.chain(PRICE_PROBE | {"f": o.fpr("width")}, """SELECT width, fpr, round(((fp / e + 1.9208::DOUBLE / e) / (1 + 3.8416::DOUBLE / e)) - 1.96::DOUBLE / (1 + 3.8416::DOUBLE / e) * sqrt(fp / e * (1 - fp / e) / e + 3.8416::DOUBLE / (4 * e * e)), 6) AS low,
    round(((fp / e + 1.9208::DOUBLE / e) / (1 + 3.8416::DOUBLE / e)) + 1.96::DOUBLE / (1 + 3.8416::DOUBLE / e) * sqrt(fp / e * (1 - fp / e) / e + 3.8416::DOUBLE / (4 * e * e)), 6) AS high FROM (SELECT *, false_positives::DOUBLE AS fp, empty::DOUBLE AS e FROM f)"""))
def fpr_confidence(spark, d):
    low, high = measure.wilson(F.col("false_positives"), F.col("empty"))
    return measure_fpr(spark, d).select("width", "fpr", F.round(low, 6).alias("low"), F.round(high, 6).alias("high"))


@query("lower_bound_point", f"SELECT o_orderkey, grid, round(log2(grid), 6) AS bound, round(2.392::DOUBLE, 6) AS grid_extra, round(log2(grid) * 0.442695::DOUBLE, 6) AS bloom_extra FROM ({BOUNDS})")
def lower_bound_point(spark, d):
    of = lambda f: F.pandas_udf(lambda grid: pd.Series([f(k) for k in grid], dtype="float64"), "double", F.PandasUDFType.SCALAR)("grid")
    rows = bounds(spark, d).select("o_orderkey", "grid", of(lambda k: measure.point_lower_bound(1 / k)).alias("bound"), of(lambda k: measure.analytic(k)["bpk"]).alias("_bpk"))
    return rows.select("o_orderkey", "grid", F.round("bound", 6).alias("bound"), F.round(F.col("_bpk") - F.col("bound"), 6).alias("grid_extra"), F.round(F.col("bound") * 0.442695, 6).alias("bloom_extra"))


EXPECT = PRICE | {"qs": o.exponential("price", [0], 101370, 49_800_000), "wt": "SELECT p.piece, p.c0, p.c1, count(q.p) / (SELECT count(*) FROM qs)::DOUBLE AS w FROM pieces p LEFT JOIN qs q ON q.p >= p.x0 AND q.p < p.x1 GROUP BY 1, 2, 3",
    "occ": f"SELECT piece, w, count(o.pos) / ((c1 - c0) * {K})::DOUBLE AS share FROM wt LEFT JOIN ones o ON o.pos >= c0 * {K} AND o.pos < c1 * {K} GROUP BY piece, w, c0, c1"}


@query("expected_fpr_skew", o.chain(EXPECT, "SELECT round(sum(w * share), 8) AS expected FROM occ"))
def expected_fpr_skew(spark, d):
    """Piece weights under a skewed workload times each piece's share of cells that hold ones."""
    f = price(spark, d)
    qs = workload.exponential(spark, d, "price", [0], 101370, 49_800_000)
    total = qs.count()
    hits = model.locate(qs, f.pieces, "p").where("x0 is not null and p < hi").groupBy("x0").agg((F.count(F.lit(1)) / total).alias("w"))
    of = F.floor(F.floor(F.col("pos") / K) / S) * S  # pieces begin at every S-th rank
    held = f.ones().groupBy(of.cast("long").alias("c0")).agg(F.count(F.lit(1)).alias("held"))
    rows = f.pieces.join(hits, "x0").join(held, "c0", "left")
    last = F.when(F.col("piece") == F.max("piece").over(Window.partitionBy("filter_id")), 1).otherwise(0)  # the last key's cell lies beyond its piece
    rows = rows.withColumn("held", F.coalesce("held", F.lit(0)) - F.when((last == 1) & ((F.col("c1") - F.col("c0")) % S == 0), 0).otherwise(last))
    return rows.agg(F.round(F.sum(F.col("w") * F.col("held") / ((F.col("c1") - F.col("c0")) * K)), 8).alias("expected"))


@query("exhaustive_fpr", o.chain(o.filter_ctes("exp", S, K) | {"pts": "SELECT 'exp' AS filter_id, unnest(range(lo, hi + 1)) AS x FROM ends", "c": o.place("pts", "x", "pos", K)},
    "SELECT count(*) AS domain, count(*) FILTER (c.pos IN (SELECT pos FROM ones)) AS maybe, (SELECT count(*) FROM keys) AS keys, round((count(*) FILTER (c.pos IN (SELECT pos FROM ones)) - (SELECT count(*) FROM keys)) / (count(*) - (SELECT count(*) FROM keys))::DOUBLE, 9) AS fpr FROM c"))
def exhaustive_fpr(spark, d):
    """Every number of the hull as a point: no sampling error."""
    ks = keys(spark, d, "exp")
    f = build_filter(ks, K, keys_per_piece=S)
    points = f.meta.select("filter_id", F.explode(F.sequence("lo", "hi")).alias("x"))
    rows = probe.probe_point(f, points).agg(F.count(F.lit(1)).alias("domain"), F.count_if("maybe").alias("maybe"))
    rows = rows.crossJoin(f.meta.agg(F.sum("n").alias("keys")))
    return rows.withColumn("fpr", F.round((F.col("maybe") - F.col("keys")) / (F.col("domain") - F.col("keys")), 9))
