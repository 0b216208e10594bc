"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINES = [] if os.environ.get("BENCH_PARTS") else ["w0_flagship", "probe_asof", "probe_segment", "probe_arrow", "golomb_bits", "elias_fano_bits", "build_filter_summary", "w4_range_width", "trie_real_suffix_probe", "store_range_read", "guarded_scan", "approx_count_ones", "bloom_point_probe"]


def seconds(action) -> float:
    t = time.perf_counter()
    action()
    took = round(time.perf_counter() - t, 3)
    print(took, end=" ", file=sys.stderr, flush=True)
    return took


def uniform_keys(spark, n: int, salt: int = 0):
    """n distinct 50-bit keys (but for chance)."""
    from pyspark.sql import functions as F

    from gridsieve.functions.keyspace import uniform50

    return spark.range(n).select(F.lit("bench").alias("filter_id"), F.expr(uniform50("id", salt)).alias("k")).distinct()


def builds(spark, noop) -> dict:
    """Seconds of building each kind of filter, and of the grid's steps, against the number of uniform keys."""
    from gridsieve.operators import bloom_ladder, grid, model, trie_range
    from gridsieve.operators.filter import Settings, build_filter, encode_segments

    out = {}
    for n in (100_000, 1_000_000, 3_000_000):
        keys = uniform_keys(spark, n).cache()
        keys.count()
        one = {"grid": seconds(lambda: noop(build_filter(keys, 4096).segments)), }
        if n <= 1_000_000:
            one["trie"] = seconds(lambda: noop(trie_range.build(keys, "real", 4)))
            one["ladder"] = seconds(lambda: noop(bloom_ladder.build(keys, [12.0, 0.0, 0.0, 0.0, 3.0])))
            ranked = model.rank_keys(keys).cache()
            one["rank"] = seconds(ranked.count)
            pieces = model.fit_spline(ranked).cache()
            one["fit"] = seconds(pieces.count)
            ones = grid.ones(grid.place_ranked(ranked, pieces, 4096, 1000)).cache()
            one["place"] = seconds(ones.count)
            one["encode"] = seconds(lambda: noop(encode_segments(ones, Settings(4096))))
            for df in (ranked, pieces, ones):
                df.unpersist()
        out[str(n)] = one | {"grid_ns_per_key": round(one["grid"] / n * 1e9)}
        keys.unpersist()
    return out


def probes(spark, noop, keys) -> dict:
    """Wall nanoseconds a probe of mixed width, all cores together: packed filters, boundary segments by codec and beta, trie, ladder."""
    from pyspark.sql import functions as F

    from gridsieve.functions.keyspace import uniform50
    from gridsieve.operators import bloom_ladder, probe, trie_range
    from gridsieve.operators.filter import build_filter
    from gridsieve.sources.tables import stored

    def queries(m):
        width = F.element_at(F.array(*[F.lit(w).cast("long") for w in (0, 16, 64, 256)]), (F.col("id") % 4 + 1).cast("int"))
        qs = spark.range(m).select(F.lit("bench").alias("filter_id"), F.col("id").alias("qid"), F.expr(uniform50("id", 9)).alias("p"), width.alias("w"))
        return stored(qs.select("filter_id", "qid", "p", (F.col("p") + F.col("w")).alias("q")), "queries")

    out, many, few = {}, queries(2_000_000), queries(200_000)
    timed = lambda name, df, m: out.__setitem__(name, round(seconds(lambda: noop(df)) / m * 1e9))
    for codec in ("golomb", "elias_fano"):
        for beta in (10, 50, 100):
            f = build_filter(keys, 8192, beta=beta, codec=codec).stored()
            timed(f"segment/{codec}/{beta}", probe.probe_segment(f, few), 20_000)
            if beta == 100:
                noop(probe.probe_arrow(f, few))
                timed(f"packed/{codec}", probe.probe_arrow(f, many), 1_000_000)
    timed("trie", trie_range.probe(stored(trie_range.build(keys, "real", 6), "trie"), many), 1_000_000)
    split = [12.0, 0.0, 0.0, 0.0, 3.0]
    timed("ladder", bloom_ladder.probe(stored(bloom_ladder.build(keys, split), "ladder"), few, split), 20_000)
    return out


def updates(spark, noop, keys) -> dict:
    """A million operations, 0, 50 and 100 in a hundred of them updates (half inserts, half deletes), on a filter with repeats of cells."""
    from pyspark.sql import functions as F

    from gridsieve.functions.keyspace import uniform50
    from gridsieve.operators import probe, update
    from gridsieve.operators.filter import build_filter
    from gridsieve.sources.tables import stored

    f, m, out = build_filter(keys, 4096, dup=True).stored(), 1_000_000, {}
    ops = spark.range(m).select("id", F.lit("bench").alias("filter_id"), F.expr(uniform50("id", 9)).alias("new"), F.expr(uniform50("id", 0)).alias("old"))
    ops = stored(ops, "operations")
    for share in (0, 50, 100):
        changes = ops.where(F.col("id") % 100 < share).select("filter_id", F.when(F.col("id") % 2 == 0, "insert").otherwise("delete").alias("op"), F.when(F.col("id") % 2 == 0, F.col("new")).otherwise(F.col("old")).alias("k"))
        reads = ops.where(F.col("id") % 100 >= share).select("filter_id", F.col("id").alias("qid"), F.col("new").alias("p"), (F.col("new") + 16).alias("q"))
        one, touched = {}, 0
        if share:
            g, segments = update.apply_ops(f, changes)
            one["updates_s"] = seconds(lambda: noop(g.segments))
            touched = segments.count()
            one["ns_per_update"] = round(one["updates_s"] / (m * share / 100) * 1e9)
        if share < 100:
            one["reads_s"] = seconds(lambda: noop(probe.probe_arrow(f, reads)))
            one["ns_per_read"] = round(one["reads_s"] / (m * (100 - share) / 100) * 1e9)
        out[str(share)] = one | {"touched_segments": touched, "operations_per_second": round(m / sum(v for k, v in one.items() if k.endswith("_s")))}
    return out


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("gridsieve-bench")
        .config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "6g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from gridsieve.plans import QUERIES

    noop = lambda df: df.write.format("noop").mode("overwrite").save()
    noop(QUERIES["w0_flagship"](spark, SF_DIR))  # warm-up
    took = {name: seconds(lambda name=name: noop(QUERIES[name](spark, SF_DIR))) for name in HEADLINES}

    more = {"builds": builds(spark, noop)} if os.environ.get("BENCH_PARTS") != "updates" else {}
    keys = uniform_keys(spark, 1_000_000).cache()
    keys.count()
    if os.environ.get("BENCH_PARTS") != "updates":
        more["probe_ns"] = probes(spark, noop, keys)
    more["updates"] = updates(spark, noop, keys)
    keys.unpersist()
    for part in more:
        print(part, more[part], file=sys.stderr)
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF_DIR.rsplit("sf", 1)[-1], **more}))


if __name__ == "__main__":
    main()
