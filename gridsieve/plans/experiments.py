"""The experiments: false-positive rates and block reads over key sets, workloads, filters and parameters."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.asof import splitters
from ..functions.keyspace import KEYSETS, keys, mix, spark_text
from ..operators import exact, measure, model, probe, update
from ..operators.filter import build_filter, k_for_budget
from ..sources import blockstore, skip
from ..sources.tables import load, shared_path, stored
from . import baselines
from . import oracle as o
from . import workload
from .registry import query

BITS50 = 1 << 50


def code_sql(k, beta, codec):
    d = f"SELECT filter_id, seg, local - coalesce(lag(local) OVER (PARTITION BY filter_id, seg ORDER BY local), 0) AS d FROM (SELECT filter_id, pos // {k * beta} AS seg, pos % {k * beta} AS local FROM ones)"
    b = (k - 1).bit_length()
    return f"SELECT sum(d // {k} + {1 + b}) AS bits, count(DISTINCT seg) AS segments FROM ({d})" if codec == "golomb" else f"SELECT count(*) * {1 + b} + count(DISTINCT seg) * {beta} AS bits, count(DISTINCT seg) AS segments FROM ({d})"


def work_sql(k, beta):
    w = k * beta
    return f"SELECT count(*) AS ones FROM (SELECT filter_id, qid, a, b, a // {w} AS seg FROM pb UNION SELECT filter_id, qid, a, b, b // {w} FROM pb) x JOIN (SELECT filter_id, pos, pos // {w} AS seg FROM ones) s ON x.filter_id = s.filter_id AND x.seg = s.seg"


def decode_arm(k, beta, codec, name="uni50"):
    ctes = o.filter_ctes(name, 150, k) | o.probe_ctes(o.uniform50_queries(name, 500, [0, 16, 256]), k) | {"c": code_sql(k, beta, codec), "w": work_sql(k, beta)}
    return f"SELECT '{codec}' AS codec, {k} AS grid, {beta} AS beta, round((bits + segments * 20) / n::DOUBLE, 6) AS bpk, CAST(ones AS BIGINT) AS ones_in_reach FROM ({o.chain(ctes, 'SELECT * FROM c, w, (SELECT count(*) AS n FROM keys)')})"


def decode_rows(spark, d, arms):
    ks = keys(spark, d, "uni50")
    qs = workload.uniform50_queries(spark, "uni50", 500, [0, 16, 256])
    parts = []
    for k, beta, codec in arms:
        f = build_filter(ks, k, keys_per_piece=150, codec=codec, beta=beta)
        reach = measure.boundary_ones(probe.cells_of(f, qs), f.ones(), f.settings.width).agg(F.count(F.lit(1)).alias("ones_in_reach"))
        size = f.segments.agg((F.sum("nbits") + 20 * F.count(F.lit(1))).alias("_b")).crossJoin(ks.agg(F.count(F.lit(1)).alias("_n")))  # one row each
        parts.append(size.crossJoin(reach).select(F.lit(codec).alias("codec"), F.lit(k).alias("grid"), F.lit(beta).alias("beta"), F.round(F.col("_b") / F.col("_n"), 6).alias("bpk"), "ones_in_reach"))
    return reduce(DataFrame.union, parts)


W5 = [(k, 100, c) for k in (16, 256) for c in ("golomb", "elias_fano")]
W6 = [(8192, b, c) for b in (10, 20, 50, 100) for c in ("golomb", "elias_fano")]
query("w5_decode_work", " UNION ALL ".join(decode_arm(*a) for a in W5))(lambda spark, d: decode_rows(spark, d, W5))
query("w6_segment_size", " UNION ALL ".join(decode_arm(*a) for a in W6))(lambda spark, d: decode_rows(spark, d, W6))

# ---- updates: the event log as operations on a filter with repeats

OPS = f"SELECT 'uni50' AS filter_id, {mix('event_id', 96)} * 524288 + event_id AS k, event_type FROM events"


def w8_sql(share):
    ctes = {"base": o.keys("uni50"), "keys": "SELECT filter_id, k FROM base", "ranked": o.ranked(), "pieces": o.pieces(150), "ends": o.ends(),
        "add": f"SELECT filter_id, k FROM ({OPS}) WHERE k % 100 < {share} AND event_type IN ('purchase', 'signup')",
        "gone": f"SELECT filter_id, k FROM keys WHERE k % 1000 < {share}",
        "final": "SELECT filter_id, k FROM (SELECT * FROM keys EXCEPT SELECT * FROM gone) UNION SELECT * FROM add", "kpos": o.place("final", "k", "pos", 256), "ones": o.ones(),
        "queries": o.uniform50_queries("uni50", 500, [0, 16, 256]), "pa": o.place("queries", "p", "a", 256), "pb": o.place("pa", "q", "b", 256), "truth": o.hit("pb", "final", "k", "p", "q", "truth"), "answers": o.hit("truth")}
    return f"SELECT {share} AS share, (SELECT count(*) FROM ({o.chain(ctes, 'SELECT * FROM final')})) AS keys, * FROM ({o.chain(ctes, o.fpr('width'))})"


@query("w8_updates", " UNION ALL ".join(w8_sql(x) for x in (0, 50, 100)))
def w8_updates(spark, d):
    ks = keys(spark, d, "uni50").select("filter_id", "k")
    f = build_filter(ks, 256, keys_per_piece=150, dup=True).stored()
    qs, parts = workload.uniform50_queries(spark, "uni50", 500, [0, 16, 256]), []
    log = load(spark, d, "events").select(F.lit("uni50").alias("filter_id"), F.expr(f"{mix('event_id', 96)} * 524288 + event_id").alias("k"), "event_type")
    for share in (0, 50, 100):
        add = log.where((F.col("k") % 100 < share) & F.col("event_type").isin("purchase", "signup")).select("filter_id", "k").distinct()
        gone = ks.where(F.col("k") % 1000 < share)
        ops = add.withColumn("op", F.lit("insert")).unionByName(gone.withColumn("op", F.lit("delete")))
        g, _ = update.apply_ops(f, ops)
        final = ks.join(gone, ["filter_id", "k"], "left_anti").union(add).distinct()
        rows = measure.fpr(exact.exact_truth(probe.probe(g, qs), final), "width")
        parts.append(rows.crossJoin(final.agg(F.count(F.lit(1)).alias("keys"))).select(F.lit(share).alias("share"), "keys", *rows.columns))
    return reduce(DataFrame.union, parts)


# ---- the block store

RUNS, BLOCK, SS = 3, 500, 100
#: Cells a key that 14 bits a key allow; the trie's suffix bits and the ladder's split are of about the same size.
SK, TB = k_for_budget(14, keys_per_piece=SS), 4
ARMS = ("grid", "trie", "ladder", "fence", "none")


def store_ctes(name, work_sql, where="true", kinds=ARMS, base_ctes=None, visible="true"):
    """Blocks as filters, and every query against the blocks whose fences it meets: grid answers, and those of other kinds."""
    base = base_ctes or {"base": o.keys(name, where), "rn": f"SELECT k, {blockstore.RUN} % {RUNS} AS run FROM base"}
    base = base | {
        "keys": f"SELECT CAST(run AS VARCHAR) || '-' || CAST((row_number() OVER (PARTITION BY run ORDER BY k) - 1) // {BLOCK} AS VARCHAR) AS filter_id, k FROM rn",
        "ranked": o.ranked(), "pieces": o.pieces(SS), "ends": o.ends(), "kpos": o.place("keys", "k", "pos", SK), "ones": o.ones(),
        "raw": work_sql, "queries": f"SELECT e.filter_id, raw.* FROM raw JOIN ends e ON p <= e.hi AND e.lo <= q WHERE {visible}",
        "pa": o.place("queries", "p", "a", SK), "pb": o.place("pa", "q", "b", SK), "truth": o.hit("pb", "keys", "k", "p", "q", "truth"), "answers": o.hit("truth")}
    if "trie" in kinds:
        t = baselines.trie_ctes(TB, True)
        base |= {k: t[k] for k in ("nb", "dep", "trie")} | {"tanswers": baselines.TRIE_HIT}
    if "ladder" in kinds:
        base |= baselines.ladder_steps(list(blockstore.SPLIT)) | {"lanswers": "SELECT t.*, (t.filter_id, t.qid) IN (SELECT filter_id, qid FROM ladder_hits) AS maybe FROM truth t"}
    return base


def io_sql(ctes, kinds=ARMS):
    source = {"grid": "answers", "trie": "tanswers", "ladder": "lanswers", "fence": "(SELECT *, true AS maybe FROM truth)"}
    per = {k: f"SELECT width, count(*) AS probes, count(*) FILTER (maybe) AS reads, count(*) FILTER (truth) AS needed, round(count(*) FILTER (maybe AND NOT truth) / nullif(count(*) FILTER (NOT truth), 0)::DOUBLE, 9) AS fpr FROM {v} GROUP BY 1" for k, v in source.items()}
    per["none"] = "SELECT width, 0 AS probes, count(*) * (SELECT count(*) FROM ends) AS reads, 0 AS needed, CAST(NULL AS DOUBLE) AS fpr FROM raw GROUP BY 1"
    parts = " UNION ALL ".join(f"SELECT '{k}' AS kind, t.width, t.queries, coalesce(r.probes, 0) AS probes, coalesce(r.reads, 0) AS reads, coalesce(r.needed, 0) AS needed, r.fpr FROM (SELECT width, count(*) AS queries FROM raw GROUP BY 1) t LEFT JOIN ({per[k]}) r USING (width)" for k in kinds)
    return o.chain(ctes, f"SELECT *, round(reads * 0.1::DOUBLE + probes * 0.001::DOUBLE, 6) AS cost_ms FROM ({parts})")


def store_of(spark, d, name="uni50", where="true"):
    return store_on(keys(spark, d, name).where(spark_text(where)))


def store_on(ks):
    return blockstore.load(ks.select("k"), RUNS, BLOCK, SK, keys_per_piece=SS)


def io_rows(store, qs, kinds=ARMS, visible=None, by=()):
    return blockstore.io_table(store, qs, kinds, visible, by=by)


EMPTY_WIDTHS = [1, 16, 64, 256]
SQ = o.uniform50_queries("uni50", None, EMPTY_WIDTHS)


def store_queries(spark, d, m=None, widths=None):
    return workload.uniform50_queries(spark, "uni50", workload.count_of(spark, d, m), widths or EMPTY_WIDTHS)


@query("store_catalog", o.chain(store_ctes("uni50", SQ), "SELECT filter_id, min(k) AS min_k, max(k) AS max_k, count(*) AS n FROM keys GROUP BY 1"))
def store_catalog(spark, d):
    return store_of(spark, d).catalog.select("filter_id", "min_k", "max_k", "n")


PRICE_ROWS = "SELECT o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) AS k FROM orders"


@query("store_range_read", f"WITH r AS ({PRICE_ROWS}), keys AS (SELECT k FROM r), q AS ({o.uniform('price', 100, [16, 5000])}) SELECT qid, r.k, o_orderkey FROM q JOIN r ON r.k BETWEEN p AND q.q")
def store_range_read(spark, d):
    rows = load(spark, d, "orders").select("o_orderkey", F.expr("CAST(round(o_totalprice * 100) AS BIGINT)").alias("k"))
    qs = workload.uniform(rows.withColumn("filter_id", F.lit("price")), "price", 100, [16, 5000]).select("qid", "p", "q")
    return blockstore.range_read(blockstore.load(rows, RUNS, BLOCK, SK, keys_per_piece=SS), qs).select("qid", "k", "o_orderkey")


@query("store_block_io", io_sql(store_ctes("uni50", SQ)))
def store_block_io(spark, d):
    return io_rows(store_of(spark, d), store_queries(spark, d))


COSTED = ("grid", "trie", "fence", "none")
SHARES = "round(reads * 0.1::DOUBLE, 6) AS io_ms, round(probes * 0.001::DOUBLE, 6) AS probe_ms, round(reads * 0.02::DOUBLE, 6) AS open_ms"


@query("store_cost_model", o.chain({"io": io_sql(store_ctes("uni50", SQ, kinds=COSTED), COSTED)}, f"SELECT *, round(io_ms / (io_ms + probe_ms + open_ms), 6) AS io_share FROM (SELECT kind, width, queries, probes, reads, {SHARES} FROM io)"))
def store_cost_model(spark, d):
    """Time by a model of 100 us a block read, 1 us a probe of a filter and 20 us to open a block that was read."""
    return blockstore.cost_model(io_rows(store_of(spark, d), store_queries(spark, d), COSTED).select("kind", "width", "queries", "probes", "reads"))


query("fence_only_probe", io_sql(store_ctes("uni50", SQ, kinds=()), ("fence",)))(lambda spark, d: io_rows(store_of(spark, d), store_queries(spark, d), ("fence",)))
query("no_filter_io", io_sql(store_ctes("uni50", SQ, kinds=()), ("none",)))(lambda spark, d: io_rows(store_of(spark, d), store_queries(spark, d), ("none",)))


@query("filter_serde", o.chain(store_ctes("uni50", o.uniform50_queries("uni50", 150, EMPTY_WIDTHS), kinds=()), "SELECT qid, filter_id, maybe FROM answers"))
def filter_serde(spark, d):
    """Every block's filter as a byte string, opened in the workers."""
    store = store_of(spark, d)
    fences = store.grid.meta.select("filter_id", "lo", "hi")
    rows = probe.candidates(store_queries(spark, d, 150).select("qid", "p", "q"), fences).drop("lo", "hi")
    return probe.probe_arrow(store.grid, rows).select("qid", "filter_id", "maybe")


def empty_only(sql):
    """The queries without a key, by the predecessor of the right end."""
    return f"SELECT x.* FROM ({sql}) x ASOF LEFT JOIN base b ON x.filter_id = b.filter_id AND x.q >= b.k WHERE coalesce(b.k < x.p, true)"


@query("w9_store_empty", io_sql(store_ctes("uni50", empty_only(SQ))))
def w9_store_empty(spark, d):
    ks = stored(keys(spark, d, "uni50"), "keys")
    # Queries are made from few bytes, so that the lookup is cut into key ranges by the keys' number.
    qs = exact.exact_truth(store_queries(spark, d), ks, splitters(ks, "k", blockstore.KEYS_A_RANGE)).where("not truth")
    return io_rows(store_on(ks), qs)


REAL = ("time", "cell", "ids")


def w10_one(name):
    return f"SELECT '{name}' AS keyset, * FROM ({io_sql(store_ctes(name, empty_only(o.halves(name, [1, 16])), o.HALF))})"


@query("w10_store_real", " UNION ALL ".join(w10_one(n) for n in REAL))
def w10_store_real(spark, d):
    parts = []
    for n in REAL:
        ks = stored(keys(spark, d, n), "keys")  # hashes of a key would repeat its expression many times
        half = ks.where(workload.HALF)
        qs = exact.exact_truth(workload.halves(ks, [1, 16]), half).where("not truth")
        parts.append(io_rows(store_on(half), qs).select(F.lit(n).alias("keyset"), "*"))
    return reduce(DataFrame.union, parts)


def near_sql(g, w, i):
    return f"SELECT filter_id, qid * 3 + {i} AS qid, width, p, q FROM ({o.chain({'keys': o.keys('uni50'), 'ranked': o.ranked()}, o.correlated('uni50', None, w, int(42 * (1 - g))))})"


W11 = [(g, " UNION ALL ".join(near_sql(g, w, i) for i, w in enumerate((1, 16, 64)))) for g in (0.0, 0.5, 1.0)]


@query("w11_store_correlated", " UNION ALL ".join(f"SELECT CAST({g} AS DOUBLE) AS degree, * FROM ({io_sql(store_ctes('uni50', q))})" for g, q in W11))
def w11_store_correlated(spark, d):
    ks = stored(keys(spark, d, "uni50"), "keys")
    ranked = model.rank_keys(ks, "bucketed", max(2, ks.count() // blockstore.KEYS_A_RANGE))
    arms = [(g, w, int(42 * (1 - g))) for g, _ in W11 for w in (1, 16, 64)]
    qs = workload.correlated_arms(ranked, workload.count_of(spark, d, None), [(w, bits) for _, w, bits in arms])
    degree = F.element_at(F.array(*[F.lit(g) for g, _, _ in arms]), F.col("arm") + 1)
    return io_rows(store_on(ks), qs.select((F.col("qid") * len(arms) + F.col("arm")).alias("qid"), degree.alias("degree"), "width", "p", "q"), by=("degree",))


def mixed_share(e):
    """e in ten left ends anywhere, the others just before a key, for every order."""
    return f"SELECT 'uni50' AS filter_id, id AS qid, CAST(16 AS BIGINT) AS width, p, p + 16 AS q FROM (SELECT id, CASE WHEN id % 10 < {e} THEN {o.uniform50('id', 9)} ELSE r.k - 3 END AS p FROM {o.ids(None)} JOIN ranked r ON r.rk = {mix('id', 70)} % r.n)"


SHARED = ("grid", "trie", "fence")


@query("w12_store_empty_share", " UNION ALL ".join(f"SELECT {e * 10} AS empty_pct, * FROM ({io_sql(store_ctes('uni50', 'SELECT * FROM (' + o.chain({'keys': o.keys('uni50'), 'ranked': o.ranked()}, mixed_share(e)) + ')', kinds=SHARED), SHARED)})" for e in range(1, 11)))
def w12_store_empty_share(spark, d):
    ranked, store, parts = model.rank_keys(keys(spark, d, "uni50")).select("filter_id", "k", "rk", "n"), store_of(spark, d), []
    n = ranked.agg(F.max("n").alias("_n"))
    for e in range(1, 11):
        ids = spark.range(workload.count_of(spark, d, None)).crossJoin(n).withColumn("rk", F.expr(mix("id", 70)) % F.col("_n")).join(ranked.drop("n"), "rk")  # n is one row
        p = F.when(F.col("id") % 10 < e, F.expr(o.uniform50("id", 9))).otherwise(F.col("k") - 3)
        parts.append(ids.select((F.col("id") * 10 + len(parts)).alias("qid"), F.lit(e * 10).alias("empty_pct"), F.lit(16).cast("long").alias("width"), p.alias("p"), (p + 16).alias("q")))
    return io_rows(store, reduce(DataFrame.union, parts), SHARED, by=("empty_pct",))


WIDER = [10**i for i in range(3, 11)]
WIDE_KINDS = ("grid", "trie", "fence", "none")


@query("w14_store_wide", io_sql(store_ctes("uni50", o.uniform50_queries("uni50", None, WIDER), kinds=WIDE_KINDS), WIDE_KINDS))
def w14_store_wide(spark, d):
    return io_rows(store_of(spark, d), store_queries(spark, d, None, WIDER), WIDE_KINDS)


ITEMS = o.uniform50("(l_orderkey * 8 + l_linenumber)", 0)
FLUSH = f"SELECT DISTINCT {ITEMS} AS k FROM lineitem"


@query("store_flush", f"WITH a AS (SELECT DISTINCT {o.uniform50('o_orderkey')} AS k FROM orders), b AS ({FLUSH}), q AS ({o.uniform50_queries('uni50', 200, [10**10])}) SELECT qid, count(*) AS found FROM q JOIN (SELECT k FROM a UNION ALL SELECT k FROM b) x ON x.k BETWEEN q.p AND q.q GROUP BY 1")
def store_flush(spark, d):
    new = load(spark, d, "lineitem").select(F.expr(ITEMS).alias("k")).distinct()
    store = blockstore.write_batch(store_of(spark, d), new)
    qs = store_queries(spark, d, 200, [10**10]).select("qid", "p", "q")
    return blockstore.range_read(store, qs).groupBy("qid").agg(F.count(F.lit(1)).alias("found"))


@query("store_compact", f"WITH a AS (SELECT k, 1 AS seq FROM (SELECT DISTINCT {o.uniform50('o_orderkey')} AS k FROM orders) UNION ALL SELECT {o.uniform50('o_orderkey')}, 2 FROM orders WHERE o_orderkey % 3 = 0) SELECT k, max(seq) AS seq FROM a GROUP BY 1")
def store_compact(spark, d):
    base = keys(spark, d, "uni50").select("k", F.lit(1).alias("seq"))
    again = load(spark, d, "orders").where("o_orderkey % 3 = 0").select(F.expr(o.uniform50("o_orderkey")).alias("k"), F.lit(2).alias("seq"))
    store = blockstore.write_batch(blockstore.load(base, RUNS, BLOCK, SK, keys_per_piece=SS), again)
    return blockstore.compact(store).data.select("k", "seq")


MIX_SQL = f"""WITH ops AS (SELECT (l_orderkey * 8 + l_linenumber) AS seq, {ITEMS} AS k FROM lineitem), w AS (SELECT * FROM ops WHERE seq % 100 <> 0), r AS (SELECT seq, k AS p, k + 10000000000 AS q FROM ops WHERE seq % 100 = 0),
    base AS (SELECT DISTINCT {o.uniform50('o_orderkey')} AS k FROM orders) SELECT r.seq, (SELECT count(*) FROM base WHERE k BETWEEN r.p AND r.q) + (SELECT count(DISTINCT k) FROM w WHERE k BETWEEN r.p AND r.q AND w.seq * 4 // t < r.seq * 4 // t) AS found FROM r, (SELECT max(seq) + 1 AS t FROM ops)"""


def mixed_run(spark, d):
    """Reads after every batch of writes see all flushed batches and the base."""
    ops = load(spark, d, "lineitem").select(F.expr("l_orderkey * 8 + l_linenumber").alias("seq"), F.expr(ITEMS).alias("k"))
    top = ops.agg(F.max("seq")).first()[0]
    store, parts = store_of(spark, d), []
    for batch in range(4):
        here = ops.where(F.expr(f"seq * 4 div {top + 1}") == batch)
        reads = here.where("seq % 100 = 0").select(F.col("seq").alias("qid"), F.col("k").alias("p"), (F.col("k") + 10**10).alias("q"))
        # A key of the base that was written again counts in both: blocks of the base are the first RUNS runs.
        got = blockstore.range_read(store, reads, keep=("run",)).groupBy("qid").agg(F.countDistinct("k", F.col("run") < RUNS).alias("found"))
        parts.append(reads.join(got, "qid", "left").select(F.col("qid").alias("seq"), F.coalesce("found", F.lit(0)).alias("found")))
        store = blockstore.write_batch(store, here.where("seq % 100 <> 0").select("k").distinct())
    return reduce(DataFrame.union, parts)


query("store_mixed_rw", MIX_SQL)(mixed_run)
RW = ("grid", "trie", "ladder", "fence")
RW_CTES = {
    "ops": f"SELECT l_orderkey * 8 + l_linenumber AS seq, {ITEMS} AS k FROM lineitem", "t": "SELECT max(seq) + 1 AS t FROM ops",
    "dealt": f"SELECT k, {blockstore.RUN} % {RUNS} AS run FROM (SELECT DISTINCT {o.uniform50('o_orderkey')} AS k FROM orders) UNION ALL SELECT DISTINCT k, {RUNS} + seq * 4 // t AS run FROM ops, t WHERE seq % 100 <> 0",
    "rn": "SELECT * FROM dealt", "base": "SELECT DISTINCT 'x' AS filter_id, k FROM dealt",
}
RW_READS = f"SELECT 'x' AS filter_id, seq * 4 + i AS qid, width, seq * 4 // t AS batch, p, p + width AS q FROM (SELECT seq, {o.uniform50('seq', 9)} AS p FROM ops WHERE seq % 100 = 0), t, (SELECT width, row_number() OVER (ORDER BY width) - 1 AS i FROM {o.widths_of([1, 16, 64, 256])})"


@query("w13_store_rw", f"SELECT *, (SELECT count(*) FROM ({o.chain(store_ctes('', empty_only(RW_READS), kinds=RW, base_ctes=RW_CTES), 'SELECT * FROM ends')})) AS built FROM ({io_sql(store_ctes('', empty_only(RW_READS), kinds=RW, base_ctes=RW_CTES, visible=f'CAST(split_part(e.filter_id, chr(45), 1) AS BIGINT) < {RUNS} + raw.batch'), RW)})")
def w13_store_rw(spark, d):
    """99 in 100 operations write, in four flushed batches, each a run with filters of its own; the others read empty ranges of four widths.

    Blocks never change, so that all reads are answered at the end, each from the blocks that were there when it came. built counts filters.
    """
    ops = stored(load(spark, d, "lineitem").select(F.expr("l_orderkey * 8 + l_linenumber").alias("seq"), F.expr(ITEMS).alias("k")), "ops")
    top = ops.agg(F.max("seq")).first()[0] or 0
    batch = F.expr(f"seq * 4 div {top + 1}")
    store = store_of(spark, d)
    for b in range(4):
        store = blockstore.write_batch(store, ops.where((batch == b) & (F.col("seq") % 100 != 0)).select("k").distinct())
    reads = ops.where("seq % 100 = 0").select(F.lit("x").alias("filter_id"), F.col("seq").alias("id"), batch.alias("batch"), F.expr(o.uniform50("seq", 9)).alias("p"))
    widths = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(w).cast("long").alias("w")) for i, w in enumerate((1, 16, 64, 256))]))
    reads = reads.withColumn("_w", widths).select("filter_id", (F.col("id") * 4 + F.col("_w.i")).alias("qid"), F.col("_w.w").alias("width"), "batch", "p", (F.col("p") + F.col("_w.w")).alias("q"))
    every = store.data.select(F.lit("x").alias("filter_id"), "k").distinct()
    reads = exact.exact_truth(reads, every).where("not truth").drop("truth", "filter_id")
    seen = F.split("filter_id", "-")[0].cast("long") < RUNS + F.col("batch")
    return io_rows(store, reads, RW, seen).withColumn("built", F.lit(store.catalog.count()))


DAY = 86_400_000_000


@query("w15_order_dates", "SELECT o_orderkey, CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS day FROM orders WHERE o_orderdate >= DATE '1995-03-10' AND o_orderdate < DATE '1995-03-18'")
def w15_order_dates(spark, d):
    """The date window through files with filters."""
    root = shared_path(spark, "orders")
    rows = load(spark, d, "orders").select("o_orderkey", F.expr(KEYSETS["order_date"].spark_expr).alias("day"))
    skip.write_guarded(rows, root, "day", 16)
    return skip.guarded_read(spark, root, "day", 9199, 9206)


@query("guarded_scan", "SELECT o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) AS k FROM orders WHERE CAST(round(o_totalprice * 100) AS BIGINT) BETWEEN 20000000 AND 20010000")
def guarded_scan(spark, d):
    root = shared_path(spark, "prices")
    skip.write_guarded(load(spark, d, "orders").select("o_orderkey", F.expr(KEYSETS["price"].spark_expr).alias("k")), root, "k", 16)
    return skip.guarded_read(spark, root, "k", 20_000_000, 20_010_000)


@query("datasource_guarded", "SELECT o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) AS k FROM orders WHERE CAST(round(o_totalprice * 100) AS BIGINT) BETWEEN 20000000 AND 20010000")
def datasource_guarded(spark, d):
    from ..sources import datasource

    root = shared_path(spark, "source")
    skip.write_guarded(load(spark, d, "orders").select("o_orderkey", F.expr(KEYSETS["price"].spark_expr).alias("k")), root, "k", 16)
    datasource.register(spark, root)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    return spark.read.format("gridsieve").option("path", root).option("key", "k").load().where(F.col("k").between(20_000_000, 20_010_000))


@query("predicate_interval", "SELECT o_orderkey, CASE WHEN o_orderkey % 3 = 0 THEN o_custkey + 1 WHEN o_orderkey % 3 = 1 THEN greatest(o_custkey, o_orderkey) ELSE o_custkey END AS lo, CASE WHEN o_orderkey % 3 = 0 THEN o_custkey + o_orderkey % 10 WHEN o_orderkey % 3 = 1 THEN o_custkey ELSE o_orderkey - 1 END AS hi FROM orders")
def predicate_interval(spark, d):
    """The interval of two comparisons for every order, of three kinds; some are empty (lo beyond hi)."""

    def intervals(key: pd.Series, cust: pd.Series) -> pd.DataFrame:
        of = lambda k, v: [[(">", v), ("<=", v + k % 10)], [("=", v), (">=", k)], [(">=", v), ("<", k)]][k % 3]
        return pd.DataFrame([skip.interval_of(of(k, v)) for k, v in zip(key.tolist(), cust.tolist())], columns=["lo", "hi"], dtype="int64")

    rows = load(spark, d, "orders").select("o_orderkey", F.pandas_udf(intervals, "lo long, hi long", F.PandasUDFType.SCALAR)("o_orderkey", "o_custkey").alias("_i"))
    return rows.select("o_orderkey", "_i.lo", "_i.hi")


@query("prefilter_range_join", o.chain({"keys": o.keys("price"), "q": o.uniform("price", 300, [0, 500])}, "SELECT qid, k.k FROM q JOIN keys k ON k.k BETWEEN q.p AND q.q"))
def prefilter_range_join(spark, d):
    ks = keys(spark, d, "price")
    qs = workload.uniform(ks, "price", 300, [0, 500]).select("qid", "p", "q")
    return skip.prefilter_range_join(qs, ks.select("k"), build_filter(ks, 16, keys_per_piece=150).stored()).select("qid", "k")


STAR = {"base": "SELECT r_name AS filter_id, CAST(round(l_extendedprice * 100) AS BIGINT) AS k FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
    "keys": "SELECT filter_id, k, count(*) AS mult FROM base GROUP BY 1, 2", "ranked": o.ranked(), "pieces": o.pieces(100), "ends": o.ends(), "kpos": o.place("(SELECT filter_id, k FROM keys)", "k", "pos", 64), "ones": o.ones(),
    "raw": o.uniform("x", 300, [0, 100], 90_000, 11_000_000), "queries": "SELECT e.filter_id, qid, width, p, q FROM raw JOIN ends e ON p <= e.hi AND e.lo <= q", "pa": o.place("queries", "p", "a", 64), "pb": o.place("pa", "q", "b", 64), "truth": o.hit("pb", "keys", "k", "p", "q", "truth"), "answers": o.hit("truth")}


@query("w16_star_guarded", o.chain(STAR, o.fpr("filter_id")))
def w16_star_guarded(spark, d):
    """A filter for each region over the star schema."""
    t = {n: load(spark, d, n) for n in ("lineitem", "orders", "customer", "nation", "region")}
    rows = t["lineitem"].join(t["orders"], F.expr("l_orderkey = o_orderkey")).join(t["customer"], F.expr("o_custkey = c_custkey")).join(t["nation"], F.expr("c_nationkey = n_nationkey")).join(t["region"], F.expr("n_regionkey = r_regionkey"))
    ks = rows.select(F.col("r_name").alias("filter_id"), F.expr("CAST(round(l_extendedprice * 100) AS BIGINT)").alias("k")).distinct()
    f = build_filter(ks, 64, keys_per_piece=100).stored()
    qs = workload.uniform(ks, "x", 300, [0, 100], 90_000, 11_000_000).drop("filter_id")
    rows = probe.candidates(qs, f.meta.select("filter_id", "lo", "hi")).drop("lo", "hi")
    return measure.fpr(exact.exact_truth(probe.probe(f, rows), ks), "filter_id")


CORPUS = {"documents": "SELECT 'documents' AS filter_id, n_chars AS k FROM documents", "pages": "SELECT 'pages', CAST(length(html) AS BIGINT) FROM pages", "benchmark": "SELECT 'benchmark', CAST(length(text) AS BIGINT) FROM benchmark", "conversations": "SELECT 'conversations', CAST(length(text) AS BIGINT) FROM conversations", "toxic": "SELECT 'toxic', d.doc_id FROM documents d JOIN labels l ON d.doc_id = l.doc_id WHERE toxic = 1"}
W17 = {"base": " UNION ALL ".join(CORPUS.values()), "keys": "SELECT filter_id, k, count(*) AS mult FROM base WHERE k IS NOT NULL GROUP BY 1, 2", "ranked": o.ranked(), "pieces": o.pieces(20), "ends": o.ends(), "kpos": o.place("(SELECT filter_id, k FROM keys)", "k", "pos", 8), "ones": o.ones(),
    "raw": o.uniform("x", 400, [0, 5], 0, 6000), "queries": "SELECT e.filter_id, qid, width, p, q FROM raw JOIN ends e ON p <= e.hi AND e.lo <= q", "pa": o.place("queries", "p", "a", 8), "pb": o.place("pa", "q", "b", 8), "truth": o.hit("pb", "keys", "k", "p", "q", "truth"), "answers": o.hit("truth")}


@query("w17_corpus_ranges", o.chain(W17, o.fpr("filter_id")))
def w17_corpus_ranges(spark, d):
    one = lambda t, e: load(spark, d, t).select(F.lit(t).alias("filter_id"), F.expr(e).cast("long").alias("k"))
    toxic = load(spark, d, "documents").join(load(spark, d, "labels").where("toxic = 1"), "doc_id", "left_semi").select(F.lit("toxic").alias("filter_id"), F.col("doc_id").alias("k"))
    ks = reduce(DataFrame.union, [one("documents", "n_chars"), one("pages", "length(html)"), one("benchmark", "length(text)"), one("conversations", "length(text)"), toxic]).where("k is not null").distinct()
    f = build_filter(ks, 8, keys_per_piece=20).stored()
    qs = workload.uniform(ks, "x", 400, [0, 5], 0, 6000).drop("filter_id")
    rows = probe.candidates(qs, f.meta.select("filter_id", "lo", "hi")).drop("lo", "hi")
    return measure.fpr(exact.exact_truth(probe.probe(f, rows), ks), "filter_id")
