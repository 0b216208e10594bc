"""Golden examples, invariants, agreement of engines and plans of the grid filter."""

import re

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridsieve.functions import asof as asof_module
from gridsieve.functions import codec
from gridsieve.functions.keyspace import float_key, keys
from gridsieve.operators import bloom_ladder, cuckoo_point, exact, grid, measure, model, probe, trie_range, update
from gridsieve.operators import filter as filter_module
from gridsieve.operators.filter import GridFilter, Settings, build_filter, k_for_budget, packed, PackedFilter
from gridsieve.plans import ORACLES, QUERIES, workload
from gridsieve.sources import skip


def table(spark, ks, name="g"):
    return spark.createDataFrame([(name, k) for k in ks], "filter_id string, k long")


def ranges(spark, pairs, name="g"):
    return spark.createDataFrame([(name, i, p, q) for i, (p, q) in enumerate(pairs)], "filter_id string, qid long, p long, q long")


def bits(payloads, nbits):
    return ["".join(map(str, np.unpackbits(np.frombuffer(p, np.uint8))[:n])) for p, n in zip(payloads, nbits)]


def test_golden_cells_and_codes(spark):
    f = build_filter(table(spark, [3, 9, 14, 40]), 4, keys_per_piece=None)
    assert sorted(r["pos"] for r in f.ones().collect()) == [0, 1, 3, 12]
    local, sizes = np.array([0, 1, 3, 12]), np.array([4])
    assert bits(*codec.golomb_encode(local, sizes, 4)) == ["00000101011001"]
    assert bits(*codec.elias_fano_encode(local, sizes, 4, 4)) == ["00011100" + "11100010"]
    qs = ranges(spark, [(20, 30), (4, 5), (0, 1), (41, 50), (9, 9), (30, 20)])
    for engine in ("asof", "segment", "arrow"):
        got = {r["qid"]: r["maybe"] for r in probe.probe(f, qs, engine).collect()}
        assert got == {0: False, 1: True, 2: True, 3: False, 4: True, 5: False}, engine
        guard = build_filter(table(spark, [3, 9, 14, 40]), 4, keys_per_piece=None, edge="guard")
        assert {r["qid"]: r["maybe"] for r in probe.probe(guard, qs, engine).collect()}[2] is False


def test_golden_trie_and_cover(spark):
    trie = trie_range.build(table(spark, [0x0105 << 48, 0x0109 << 48, 0x0300 << 48]))
    got = {(r["lo"] >> 48, r["hi"] >> 48) for r in trie.collect()}
    assert got == {(0x0105, 0x0105), (0x0109, 0x0109), (0x0300, 0x03FF)}
    real = trie_range.build(table(spark, [0x0105 << 48, 0x0109 << 48, 0x0300 << 48]), "real", 4)
    assert (0x0300, 0x030F) in {(r["lo"] >> 48, r["hi"] >> 48) for r in real.collect()}
    pieces = {(r["level"], r["v"]) for r in bloom_ladder.cover(ranges(spark, [(5, 12)]), 5).collect()}
    assert pieces == {(0, 5), (1, 3), (2, 2), (0, 12)}


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.integers(0, 799), min_size=1, max_size=40), min_size=1, max_size=6), st.sampled_from([("golomb", 8), ("golomb", 5), ("elias_fano", 8), ("elias_fano", 5), ("golomb", 1), ("elias_fano", 1)]))
def test_codecs_are_lossless(segments, kind):
    name, k = kind
    local = np.array([x for s in segments for x in sorted(s)])
    sizes = np.array([len(s) for s in segments])
    payloads, nbits = codec.encode(name, local, sizes, k, 800)
    assert (codec.decode(name, payloads, sizes, k, 800) == local).all()
    assert all((n + 7) // 8 == len(p) for n, p in zip(nbits.tolist(), payloads))


@settings(max_examples=60, deadline=None)
@given(st.sets(st.integers(-(1 << 62), 1 << 61), min_size=2, max_size=30), st.integers(1, 5000))
def test_exact_cells_match_big_integers(xs, k):
    x = np.array(sorted(xs))
    x0, x1 = np.full(len(x), x[0]), np.full(len(x), x[-1])
    if int(x[-1]) - int(x[0]) < 1 << 62:
        got = codec.exact_cells(x, x0, x1, np.zeros(len(x), np.int64), np.full(len(x), len(x) - 1), k)
        want = [(int(v) - int(x[0])) * (len(x) - 1) * k // (int(x[-1]) - int(x[0])) for v in x]
        assert got.tolist() == want and want == sorted(want)


ODD = {
    "one": [7], "two": [7, 8], "negative": [-(10**12), -5, 0, 3, 10**12], "wide": [-(1 << 60), 1 << 60], "around_2_53": [(1 << 53) + i for i in range(-3, 4)],
    "tens": list(range(0, 2000, 10)), "jumps": [1, 2, 3, 50_000, 50_001, 90_000],
}


@pytest.mark.parametrize("numeric", ["exact", "double"])
def test_no_false_negatives_and_engines_agree(spark, numeric):
    ks = spark.createDataFrame([(n, k) for n, v in ODD.items() for k in v], "filter_id string, k long")
    rnd = np.random.default_rng(1)
    pairs = []
    for n, v in ODD.items():
        for i, k in enumerate(v[:60]):
            a, b = rnd.integers(0, 20, 2).tolist()
            pairs += [(n, len(pairs), k, k), (n, len(pairs) + 1, k - a, k + b), (n, len(pairs) + 2, k + 1, k + 1 + b)]
    pairs.append(("one", len(pairs), None, 9))
    qs = spark.createDataFrame(pairs, "filter_id string, qid long, p long, q long")
    for kind, edge in (("golomb", "clamp"), ("elias_fano", "guard")):
        f = build_filter(ks, 16, keys_per_piece=3, numeric=numeric, codec=kind, edge=edge, beta=4).stored()
        answers = [{(r["filter_id"], r["qid"]): r["maybe"] for r in probe.probe(f, qs, e).collect()} for e in ("asof", "segment", "arrow")]
        assert answers[0] == answers[1] == answers[2]
        truth = {(r["filter_id"], r["qid"]): r["truth"] for r in exact.exact_truth(qs, ks).collect()}
        assert all(answers[0][k] for k, t in truth.items() if t) and answers[0][("one", len(pairs) - 1)] is False


def agreed(spark, ks, pairs, **settings):
    """Answers of the three engines, which must be equal and deny no key."""
    f = build_filter(table(spark, ks), **settings).stored()
    qs = ranges(spark, pairs)
    answers = [{r["qid"]: r["maybe"] for r in probe.probe(f, qs, e).collect()} for e in ("asof", "segment", "arrow")]
    assert answers[0] == answers[1] == answers[2]
    for i, (p, q) in enumerate(pairs):
        assert answers[0][i] or p > q or not any(p <= k <= q for k in ks), (p, q)
    return answers[0]


@pytest.mark.parametrize("numeric", ["exact", "double"])
def test_keys_of_the_whole_range(spark, numeric):
    """Knots more than 2^63 apart, as of signed hash values."""
    ks = [-(1 << 63) + 5, -(1 << 62), -7, 12, 1 << 40, (1 << 63) - 9]
    pairs = [(k, k) for k in ks] + [(k - 2, k + 2) for k in ks] + [(-(1 << 61), -(1 << 60)), (20, 1 << 39), (1 << 61, 1 << 62)]
    for s in (None, 2):
        got = agreed(spark, ks, pairs, grid=64, keys_per_piece=s, numeric=numeric)
        assert sum(got[i] for i in range(12, 15)) < 3


def test_cells_beyond_doubles(spark):
    """Cells above 2^53 stay exact in all engines."""
    ks = [3, 1 << 58, (1 << 58) + 1, (1 << 59) + 12345, (1 << 60) + 1]
    got = agreed(spark, ks, [(k + d, k + d) for k in ks for d in (-1, 0, 1)], grid=1 << 52, keys_per_piece=None, beta=1)
    assert not all(got.values())


def test_negative_keys_in_the_trie(spark):
    ks = [-(10**12), -5000, -3, 7, 10**9, -(1 << 63), (1 << 63) - 1]
    qs = ranges(spark, [(k, k) for k in ks] + [(k - 1 if k > -(1 << 63) else k, k) for k in ks] + [(-4000, -2000), (8, 10**8)])
    for suffix, bits in (("none", 0), ("real", 5), ("hash", 5)):
        got = {r["qid"]: r["maybe"] for r in trie_range.probe(trie_range.build(table(spark, ks), suffix, bits), qs, suffix, bits).collect()}
        assert all(got[i] for i in range(14)), suffix


def test_float_keys(spark):
    """Doubles by their image: order is kept, and filters over them deny no key."""
    xs = [-1e300, -2.5, -2.4999999, -1e-310, -0.0, 0.0, 5e-324, 0.3, 0.33, 0.6, 1e17, 1e300]
    rows = spark.createDataFrame([(x,) for x in [*xs, None, float("nan")]], "x double").select("x", float_key(F.col("x")).alias("k")).collect()
    image = {r["x"]: r["k"] for r in rows if r["k"] is not None}
    assert len([r for r in rows if r["k"] is None]) == 2 and image[-0.0] == image[0.0] == 0
    assert [image[x] for x in xs] == sorted(image[x] for x in xs) and len(set(image.values())) == len(xs) - 1
    far = [tuple(r["k"] for r in spark.createDataFrame([(1e40,), (1e250,)], "x double").select(float_key(F.col("x")).alias("k")).collect())]
    got = agreed(spark, sorted(set(image.values())), [(image[x], image[x]) for x in xs] + far, grid=32, keys_per_piece=4)
    assert sum(got.values()) == len(xs)
    with pytest.raises(TypeError):
        build_filter(spark.createDataFrame([("g", 0.5)], "filter_id string, k double"), 8)


def test_many_segments_decode_fast():
    import time

    draw = np.random.default_rng(2)
    sizes = np.full(8000, 100)
    local = np.sort(draw.integers(0, 1600, (8000, 100)), axis=1).ravel()
    payloads, _ = codec.encode("elias_fano", local, sizes, 16, 100)
    start = time.time()
    assert (codec.decode("elias_fano", payloads, sizes, 16, 100) == local).all()
    assert time.time() - start < 1


def test_ranges_of_large_tables(spark, monkeypatch):
    """As-of lookups, neighbours, ranks and range joins in many key ranges equal their plain forms; no window holds a whole filter."""
    for name, value in (("SMALL", 0), ("ROWS_A_RANGE", 40)):
        monkeypatch.setattr(asof_module, name, value)
    monkeypatch.setattr(probe, "SMALL", 0)
    monkeypatch.setattr(probe, "ROWS_A_RANGE", 40)
    rnd = np.random.default_rng(6)
    ks = sorted({*rnd.integers(0, 500, 200).tolist(), *rnd.integers(0, 10**6, 300).tolist()})
    points = [*rnd.integers(-5, 10**6, 100).tolist(), *[77] * 90]
    t = table(spark, ks)
    got = asof_module.asof(spark.createDataFrame([("g", x) for x in points], "filter_id string, x long"), t, "x", "k", [])
    assert sorted((r["x"], r["k"]) for r in got.collect()) == sorted((x, max((k for k in ks if k <= x), default=None)) for x in points)
    near = asof_module.neighbours(t, "k", "a", "b")
    assert {r["k"]: (r["a"], r["b"]) for r in near.collect()} == {k: (ks[i - 1] if i else None, ks[i + 1] if i + 1 < len(ks) else None) for i, k in enumerate(ks)}
    qs = ranges(spark, [(0, 40), (300, 900), (5, 3), (-9, -1), (10**6, 10**7), (400, 500_000)])
    pairs = probe.range_pairs(qs, t)
    want = sorted((i, k) for i, (p, q) in enumerate([(0, 40), (300, 900), (5, 3), (-9, -1), (10**6, 10**7), (400, 500_000)]) for k in ks if p <= k <= q)
    assert sorted((r["qid"], r["k"]) for r in pairs.collect()) == want
    monkeypatch.setattr(filter_module, "SMALL", 0)
    monkeypatch.setattr(filter_module, "ONE_TASK", 100)
    f = build_filter(t, 16, keys_per_piece=20)
    assert f.meta.first()["n"] == len(ks) and {r["pos"] for r in f.ones().collect()} == {r["pos"] for r in build_filter(t, 16, keys_per_piece=20).stored().ones().collect()}
    for df in (f.segments, f.pieces, near, trie_range.build(t), pairs):
        plan = df._jdf.queryExecution().optimizedPlan().toString()
        assert not re.search(r"Window .*\[filter_id#\d+\], \[(k|_k|pos|c0|x0)#", plan), plan
    cuts = sorted(rnd.integers(0, 1000, 900).tolist())
    values = spark.range(-5, 1005).select("id", asof_module.range_number(F.col("id"), cuts[::3]).alias("a"), asof_module.range_number(F.col("id"), cuts).alias("b")).collect()
    assert all(r["a"] == sum(c <= r["id"] for c in cuts[::3]) and r["b"] == sum(c <= r["id"] for c in cuts) for r in values)


def test_laws(spark, sf_dir):
    ks = keys(spark, sf_dir, "uni50").cache()
    n = ks.count()
    f = build_filter(ks, 64, keys_per_piece=100).stored()
    flat = {r["width"]: r for r in measure.fpr(exact.exact_truth(probe.probe(f, workload.uniform50_queries(spark, "uni50", 8000, [0, 256, 10**6])), ks), "width").collect()}
    for r in flat.values():
        assert r["false_negatives"] == 0 and 0.4 / 64 < r["fpr"] < 1.4 / 64  # about 1/K whatever the width
    s = measure.space(f.segments, f.pieces).first()
    assert abs(s["code_bpk"] - (1.58 + 6)) < 0.3
    ef = build_filter(ks, 64, keys_per_piece=100, codec="elias_fano")
    assert 0.2 < measure.space(ef.segments, ef.pieces).first()["code_bpk"] - s["code_bpk"] < 0.6
    dense = keys(spark, sf_dir, "dense_orders")
    rows = exact.exact_truth(probe.probe(build_filter(dense, 16, keys_per_piece=50), workload.uniform(dense, "dense_orders", 500, [0, 3])), dense)
    assert rows.where("maybe and not truth").count() == 0  # the grid is larger than the domain
    near = exact.exact_truth(probe.probe(f, workload.correlated(model.rank_keys(ks), 500, 0, 0)), ks)
    assert measure.fpr(near).first()["fpr"] > 0.9 and n > 1000  # right beside a key nothing is filtered
    assert k_for_budget(16) == 2 ** 13 or 10_000 < k_for_budget(16) < 14_000


def test_updates_equal_a_frozen_rebuild(spark):
    f = build_filter(table(spark, range(0, 3000, 7)), 8, keys_per_piece=50, dup=True, beta=10).stored()
    ops = spark.createDataFrame([("g", "insert", k) for k in range(1, 3000, 50) if k % 7] + [("g", "delete", k) for k in range(0, 3000, 70)], "filter_id string, op string, k long")
    new, touched = update.apply_ops(f, ops)
    final = set(range(0, 3000, 7)) - set(range(0, 3000, 70)) | set(range(1, 3000, 50))
    want = update.rebuilt_ones(f, table(spark, final))
    assert new.ones().exceptAll(want).count() == 0 and want.exceptAll(new.ones()).count() == 0
    assert touched.count() <= f.segments.count()
    golden = build_filter(table(spark, [3, 9, 14, 40]), 4, keys_per_piece=None, dup=True).stored()
    ops = spark.createDataFrame([("g", "insert", 4), ("g", "delete", 3)], "filter_id string, op string, k long")
    kept = update.apply_ops(golden, ops)[0]
    assert probe.probe(kept, ranges(spark, [(4, 4)])).first()["maybe"]


def test_ranks_and_lookups_by_range(spark, sf_dir):
    ks = keys(spark, sf_dir, "by_event_type")
    one, two = (model.rank_keys(ks, m, 8).select("filter_id", "k", "rk", "n") for m in ("window", "bucketed"))
    assert one.exceptAll(two).count() == 0 and one.count() == two.count()


def test_baselines_miss_nothing(spark, sf_dir):
    ks = keys(spark, sf_dir, "price").cache()
    own = ks.select("filter_id", F.col("k").alias("qid"), (F.col("k") - 2).alias("p"), (F.col("k") + 5).alias("q"))
    split = [8.0, 0.0, 2.0]
    for rows in (trie_range.probe(trie_range.build(ks, "real", 4), own), bloom_ladder.probe(bloom_ladder.build(ks, split), own, split)):
        assert rows.where("not maybe").count() == 0
    tables = cuckoo_point.build(ks, 8, 3)
    assert cuckoo_point.probe(tables, ks.select("filter_id", F.col("k").alias("qid"), F.col("k").alias("x")), 8, 3).where("not maybe").count() == 0


def test_persist_and_pack(spark, tmp_path):
    f = build_filter(table(spark, range(0, 500, 3)), 8, keys_per_piece=20)
    f.save(str(tmp_path / "f"))
    g = GridFilter.load(spark, str(tmp_path / "f"))
    assert g.settings == f.settings and g.ones().exceptAll(f.ones()).count() == 0
    p = PackedFilter(bytes(packed(g).first()["packed"]))
    x = np.arange(0, 500)
    assert p.might_contain(x, x)[::3].all()


def test_empty_sets(spark):
    f = build_filter(table(spark, []), 8)
    assert f.segments.count() == 0 and probe.probe(f, ranges(spark, [(1, 2)])).count() == 0
    assert isinstance(f.settings, Settings)


def test_plans(spark, sf_dir, tmp_path):
    """Only the key is read, nothing is a Cartesian product, no window runs without partitions."""
    ks = keys(spark, sf_dir, "price")
    f = build_filter(ks, 16, keys_per_piece=100).stored()
    rows = probe.probe(f, workload.uniform50_queries(spark, "price", 100, [0]))
    plan = rows._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan and "SinglePartition" not in plan
    scan = ks._jdf.queryExecution().toString()
    assert "ReadSchema: struct<o_totalprice:double>" in scan
    skip.write_guarded(spark.range(1000).selectExpr("id * 10 as k", "id"), str(tmp_path / "t"), "k", 8)
    assert len(skip.surviving_files(spark, str(tmp_path / "t"), 4000, 4010)) <= 2
    assert skip.guarded_read(spark, str(tmp_path / "t"), "k", 4000, 4010).count() == 2
    assert skip.guarded_read(spark, str(tmp_path / "t"), "k", 4001, 4009).count() == 0


def test_register():
    assert len(QUERIES) > 150 and set(ORACLES) <= set(QUERIES)
