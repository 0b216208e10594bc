"""Queries against their SQL on the smallest tables, and shapes that earlier reviews found wrong."""

import tracemalloc
from pathlib import Path

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from gridsieve.functions import codec
from gridsieve.functions.asof import neighbours
from gridsieve.operators import bloom_ladder, measure, probe, slices, trie_range
from gridsieve.operators.filter import PackedFilter, Settings, build_filter, pack_keys, packed
from gridsieve.plans import ORACLES, QUERIES, rates
from gridsieve.sources import blockstore

ON_ORDERS = ["budget_to_k", "cuckoo_space", "lower_bound_gap", "lower_bound_point", "predicate_interval", "source_range", "udtf_dyadic"]


def of_sql(sf_dir, name):
    con = duckdb.connect()
    for path in Path(sf_dir).glob("*.parquet"):
        con.execute(f"CREATE VIEW {path.stem} AS SELECT * FROM read_parquet('{path}')")
    return con.execute(ORACLES[name]).fetchall()


def in_order(rows):
    return sorted((tuple(round(v, 7) if isinstance(v, float) else v for v in r) for r in rows), key=str)


@pytest.mark.parametrize("name", ["w18_ablation_edge", "store_mixed_rw", *ON_ORDERS])
def test_equals_its_sql(spark, sf_dir, name):
    assert in_order(QUERIES[name](spark, sf_dir).collect()) == in_order(of_sql(sf_dir, name))


@pytest.mark.parametrize("confirm", [True, False])
def test_packed_ladder_equals_the_joins(spark, monkeypatch, confirm):
    rng = np.random.default_rng(5)
    ks = spark.createDataFrame([(f, int(k)) for f in "ab" for k in np.unique(rng.integers(-(1 << 40), 1 << 40, 300))] + [("one", 7)], "filter_id string, k long")
    rows = [(f, i * 3 + j, int(p), int(p) + int(w)) for j, f in enumerate(("a", "b", "none")[: 2 + confirm]) for i, (p, w) in enumerate(zip(rng.integers(-(1 << 40), 1 << 40, 200), np.tile([0, 5, 90, 400], 50)))]
    rows += [("a", 10_000 + i, r["k"] - 3, r["k"] + 2) for i, r in enumerate(ks.where("filter_id = 'a'").collect())] + [("one", 20_000, 0, 9), ("one", 20_001, None, 9), ("one", 20_002, 9, 0)]
    qs = spark.createDataFrame(rows, "filter_id string, qid long, p long, q long")
    split = [6.0, 0.0, 1.5, 0.0]
    got = in_order(bloom_ladder.answer(ks, qs, split, confirm).collect())
    assert got == in_order(bloom_ladder.probe(bloom_ladder.build(ks, split), qs, split, confirm).collect())
    assert all(r[-1] for r in got if r[1] == 20_000 or r[0] == "a" and 10_000 <= r[1] < 20_000 and r[2] > 0)
    monkeypatch.setattr(bloom_ladder, "AT_ONCE", 7)
    monkeypatch.setattr(bloom_ladder, "CHUNK_BITS", 128)
    assert got == in_order(bloom_ladder.answer(ks, qs, split, confirm).collect())


@pytest.mark.parametrize("name", ["udf_might_contain", "sql_surface", "udaf_build_filter"])
def test_filters_of_whole_tables_are_asked_by_name(spark, sf_dir, name):
    got = QUERIES[name](spark, sf_dir)
    assert "packed" not in got._jdf.queryExecution().optimizedPlan().toString()  # no filter's bytes in a row
    assert in_order(got.collect()) == in_order(of_sql(sf_dir, name))


def test_decoding_needs_little_memory():
    sizes, grid = np.full(20_000, 100), 4096
    local = np.sort(np.random.default_rng(1).integers(0, grid * 100, (20_000, 100)), 1).ravel()
    payloads, _ = codec.encode("golomb", local, sizes, grid, 100)
    tracemalloc.start()
    assert (codec.decode("golomb", payloads, sizes, grid, 100) == local).all()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 10 * local.nbytes


def test_interval_of_a_rate_without_cases(spark):
    low, high = measure.wilson(F.col("hits"), F.col("total"))
    rows = spark.createDataFrame([(0, 0), (1, 10)], "hits long, total long").select(low.alias("low"), high.alias("high")).collect()
    assert np.isnan(rows[0]["low"]) and np.isnan(rows[0]["high"]) and 0 < rows[1]["low"] < 0.1 < rows[1]["high"]


def test_neighbours_by_range_under_any_name(spark):
    ks = spark.createDataFrame([("g", k) for k in range(0, 50, 5)], "filter_id string, _k long")
    got = {r["_k"]: r["_next"] for r in neighbours(ks, "_k", None, "_next", cuts=[10, 30]).collect()}
    assert got == {k: k + 5 if k < 45 else None for k in range(0, 50, 5)}


@pytest.mark.parametrize("name", ON_ORDERS)
def test_reads_a_table(spark, sf_dir, name):
    assert "orders.parquet" in "".join(QUERIES[name](spark, sf_dir).inputFiles())


def test_tries_of_all_suffixes_by_one_lookup(spark):
    rng = np.random.default_rng(7)
    ks = spark.createDataFrame([("a", int(k)) for k in np.unique(np.append(rng.integers(-(1 << 40), 1 << 40, 300), rng.integers(0, 3000, 200)))] + [("one", 7)], "filter_id string, k long")
    ends = np.append(rng.integers(-(1 << 41), 1 << 41, 300), rng.integers(-500, 4000, 300))
    rows = [(f, i * 3 + j, int(p), int(p) + int(w)) for j, f in enumerate(("a", "one", "none")) for i, (p, w) in enumerate(zip(ends, np.tile([0, 5, 90, -1], 150)))]
    qs = spark.createDataFrame(rows, "filter_id string, qid long, p long, q long")
    for cuts in ([], [-1000, 0, 700]):
        got = trie_range.probe_suffixes(trie_range.depths(ks, cuts), qs, [0, 4, 8], cuts).collect()
        for i, bits in enumerate((0, 4, 8)):
            want = {r["filter_id"] + str(r["qid"]): r["maybe"] for r in trie_range.probe(trie_range.build(ks, "real", bits), qs).collect()}
            assert {r["filter_id"] + str(r["qid"]): r[f"maybe_{i}"] for r in got} == want


def test_filters_of_a_kind_are_answered_in_one_pass(spark, sf_dir):
    arms = [*rates.grids((8, 10)), rates.Arm("trie", 0), rates.Arm("trie", 4)]
    parts = rates.rates_rows(spark, sf_dir, "uni50", arms, [rates.uniform50([0])], "true", ("workload", "kind_of_range"), True)
    found = sorted((r["kind"], r["param"], r["kind_of_range"]) for part in parts for r in part.collect())
    assert len(parts) == 2 and found == sorted((a.kind, a.label, w) for a in arms for w in ("0", "mixed"))
    assert [len(part) for _, part in rates.passes(arms, 1 << 24)] == [1, 1, 2]  # a worker holds one large grid at once


def test_filters_beyond_a_broadcast_are_dealt(spark, monkeypatch):
    rng = np.random.default_rng(3)
    ks = spark.createDataFrame([(f"b{i % 40}", int(k)) for i, k in enumerate(np.unique(rng.integers(0, 1 << 40, 2000)))], "filter_id string, k long")
    rows = [(f"b{i % 41}", i, int(p), int(p) + int(w)) for i, (p, w) in enumerate(zip(rng.integers(0, 1 << 40, 800), np.tile([0, 5, 90, 400], 200)))] + [("b1", 900, None, 3)]
    qs = ks.where("filter_id = 'b3'").selectExpr("filter_id", "k AS qid", "k - 2 AS p", "k + 1 AS q").union(spark.createDataFrame(rows, "filter_id string, qid long, p long, q long"))
    f, split = build_filter(ks, 16, keys_per_piece=10).stored(), [6.0, 0.0, 1.5]
    want = in_order(probe.probe_arrow(f, qs).collect()), in_order(bloom_ladder.answer(ks, qs, split).collect())
    joined = lambda *_: pytest.fail("joined bit by bit")
    for module, name in ((probe, "probe_segment"), (bloom_ladder, "probe")):
        monkeypatch.setattr(module, "MOST_BROADCAST", 10)
        monkeypatch.setattr(module, name, joined)
    monkeypatch.setattr(probe.dealt, "BYTES_A_TASK", 500)
    assert (in_order(probe.probe_arrow(f, qs).collect()), in_order(bloom_ladder.answer(ks, qs, split).collect())) == want


@pytest.mark.parametrize("low", [0, -(1 << 40)])
def test_filters_of_keys_at_hand_equal_the_built(spark, low):
    rng = np.random.default_rng(11)
    ks = {name: np.unique(rng.integers(low, 1 << 40, n)) for name, n in (("a", 300), ("b", 1), ("c", 2), ("d", 41))} | {"e": np.arange(5, 90)}
    rows, split = spark.createDataFrame([(f, int(k)) for f, v in ks.items() for k in v], "filter_id string, k long"), [6.0, 0.0, 1.5]
    for settings in ({"keys_per_piece": 10}, {"keys_per_piece": None, "codec": "elias_fano", "dup": True}):
        f = build_filter(rows, 50, **settings)
        want = {r["filter_id"]: bytes(r["packed"]) for r in packed(f).collect()}
        assert {name: pack_keys(f.settings, k) for name, k in ks.items()} == want
        assert all((a.ones == PackedFilter(b).ones).all() for a, b in zip(PackedFilter.several(list(want.values())), want.values(), strict=True))
    tries = {(r["filter_id"], r["k"]): (r["lo"], r["hi"]) for r in trie_range.build(rows, "real", 4).collect()}
    assert {(n, int(k)): (int(a), int(b)) for n, v in ks.items() for k, a, b in zip(v, *trie_range.intervals(v, 4), strict=True)} == tries
    p = rng.integers(low, 1 << 40, 500)
    names, p = np.repeat(np.arange(len(ks)), 600), np.tile(np.append(p, ks["a"][:100] - 2), len(ks))
    q = p + np.tile([0, 5, 90], len(p) // 3)
    other = bloom_ladder.PackedLadder(bloom_ladder.pack(rows, split).toArrow(), split)
    of = np.array([other.names.index(n) for n in ks])
    assert (bloom_ladder.PackedLadder.of(list(ks.values()), split).maybe(names, p, q) == other.maybe(of[names], p, q)).all()


def test_store_runs_in_one_pass(spark, monkeypatch):
    rng = np.random.default_rng(13)
    ks = np.unique(np.append(rng.integers(-1000, 1 << 40, 1500), np.arange(7000, 7600)))
    store = blockstore.load(spark.createDataFrame([(int(k),) for k in ks], "k long"), 3, 20, 100, keys_per_piece=10)
    p = np.concatenate((rng.integers(-2000, 1 << 40, 300), rng.choice(ks, 100) - 3, np.full(300, 7100)))
    rows = [(i, int(x), int(x) + w, w, i % 3 * 0.5) for i, (x, w) in enumerate(zip(p, [1, 16, 300, 3000] * 175))] + [(900, 9, 5, 1, 0.0), (901, None, 5, 1, 0.5), (902, 5, None, 1, None)]
    qs = spark.createDataFrame(rows, "qid long, p long, q long, width long, degree double")
    want = in_order(blockstore.io_table(store, qs, ("grid", "trie", "ladder", "fence", "none"), F.lit(True), by=("degree",)).where("degree is not null").collect())
    for name, value in (("BLOCKS_A_RANGE", 4), ("ROWS_A_TASK", 60), ("AT_ONCE", 100)):
        monkeypatch.setattr(blockstore, name, value)
    for name in ("build_filter", "fenced", "exact_truth", "answered"):
        monkeypatch.setattr(blockstore, name, lambda *_, **__: pytest.fail("more than one pass over the queries' blocks"))
    got = blockstore.io_table(store, qs, ("grid", "trie", "ladder", "fence", "none"), by=("degree",)).where("degree is not null").collect()
    assert in_order(got) == want and len(want) == 5 * 12


@pytest.mark.parametrize("name", ["w9_store_empty", "w11_store_correlated"])
def test_store_queries_equal_their_sql(spark, sf_dir, name):
    assert in_order(QUERIES[name](spark, sf_dir).collect()) == in_order(of_sql(sf_dir, name))


@pytest.mark.parametrize("name", ["w1_point_panel", "w2_real_pareto", "w1_synthetic_pareto"])
def test_rates_of_slices_equal_their_sql(spark, sf_dir, monkeypatch, name):
    monkeypatch.setattr(slices, "KEYS_A_SLICE", 300)
    monkeypatch.setattr(slices, "ENDS_A_TASK", 400)
    monkeypatch.setattr(slices, "ROWS_A_RANGE", 500)
    monkeypatch.setattr(slices, "BLOOM_PIECE", 256)
    monkeypatch.setattr(rates, "joined_rates", lambda *_: pytest.fail("joined bit by bit"))
    assert in_order(QUERIES[name](spark, sf_dir).collect()) == in_order(of_sql(sf_dir, name))


@pytest.mark.parametrize(("length", "grid"), [(1 << 20, 7), (1 << 39, 199_000_000), (1 << 49, 1 << 24), (1 << 62, 1 << 40)])
def test_cells_are_exact(length, grid):
    rng = np.random.default_rng(19)
    x0 = rng.integers(-(1 << 61), 1 << 61, 300)
    x1, c0 = x0 + rng.integers(1, length, 300), rng.integers(0, 1000, 300)
    x = np.where(rng.random(300) < 0.2, x1, x0 + (rng.random(300) * (x1 - x0)).astype(np.int64))
    want = [int(a) * grid + (int(v) - int(l)) * grid * 5 // (int(h) - int(l)) for v, l, h, a in zip(x, x0, x1, c0)]
    assert codec.exact_cells(x, x0, x1, c0, c0 + 5, grid).tolist() == want


@pytest.mark.parametrize("edge", ["guard", "clamp"])
@pytest.mark.parametrize("n", [1, 2, 101, 102, 550])
def test_slices_of_a_grid_equal_the_whole(edge, n):
    rng = np.random.default_rng(n)
    k = np.unique(rng.integers(0, 1 << 30, n))
    whole = PackedFilter(pack_keys(Settings(37, 20, "golomb", 50, edge=edge), k))
    firsts = np.arange(0, max(len(k) - 1, 1), 100)
    p = np.concatenate((rng.integers(-1000, (1 << 30) + 1000, 500), k - 1, k))
    for w in (0, 9, 1 << 22):
        for i, a in enumerate(firsts):
            last = a == firsts[-1]
            part = slices.Grid(k[a:] if last else k[a : a + 100], int(a), None if last else int(k[a + 100]), len(k), 37, 50, 20, "golomb", edge)
            of = p[np.searchsorted(k[firsts[1:]], p, side="right") == i]
            got = part.next_one(part.cells(part.located(of))) <= part.cells(part.located(of + w))
            assert (got == whole.might_contain(of, of + w)).all()
