"""False-positive rates against space: key sets, workloads, filters and parameters, every size measured on the filter that was built."""

from __future__ import annotations

import math
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.asof import ROWS_A_RANGE, splitters
from ..functions.keyspace import KEYSETS, key_column, keys, mix, spark_text
from ..operators import bloom_ladder, bloom_point, cuckoo_point, exact, measure, model, probe, slices, trie_range
from ..operators.filter import META_BITS, Settings, build_filter, k_for_budget, packed
from ..sources.tables import load, stored
from . import baselines
from . import oracle as o
from . import workload
from .core import delta_ctes, golomb_sql
from .registry import query

#: Filters built beside each other; bytes of a key in a decoded filter and its code; least rows of an as-of range, and ranges where rows are few.
AT_ONCE, BYTES_A_KEY, LEAST_ROWS, TASKS = 4, 12, 10_000, 24


@dataclass(frozen=True)
class Work:
    """A workload under a label: SQL over the name of a key set, a function of (spark, folder, name, keys, all keys of the set), and its left ends
    (id, p), a function of (spark, folder, name, runs of the keys), each of which comes with every width."""

    label: object
    sql: object
    make: object
    ends: object
    widths: list
    others: bool = False  # whether left ends are the other half's keys


def uniform50(widths, label="uniform", m=None):
    return Work(label, lambda n: o.uniform50_queries(n, m, widths), lambda spark, d, n, ks, every: workload.uniform50_queries(spark, n, workload.count_of(spark, d, m), widths), lambda spark, d, n, runs: workload.uniform50_ends(spark, n, workload.count_of(spark, d, m)), widths)


def uniform(widths, low=None, span=None, label="uniform", m=None):
    def ends(spark, d, n, runs):
        first, size = (runs.low, runs.high - runs.low + 1) if span is None else (low, span)
        return workload.uniform_ends(runs.table, n, workload.count_of(spark, d, m), first, size)

    return Work(label, lambda n: o.uniform(n, m, widths, low, span), lambda spark, d, n, ks, every: workload.uniform(ks, n, workload.count_of(spark, d, m), widths, low, span), ends, widths)


def exponential(widths):
    return Work("exponential", lambda n: o.exponential(n, widths), lambda spark, d, n, ks, every: workload.exponential(spark, d, n, widths), lambda spark, d, n, runs: workload.exponential_ends(spark, d, n), widths)


def correlated(degree, width, bits):
    spread = int(bits * (1 - degree))

    def ends(spark, d, n, runs):
        return stored(workload.correlated(runs.rows(slices.KEYS, n), workload.count_of(spark, d, None), width, spread).select(F.col("qid").alias("id"), "p"), "ends")

    return Work(degree, lambda n: o.correlated(n, None, width, spread), lambda spark, d, n, ks, every: workload.correlated(model.rank_keys(ks), workload.count_of(spark, d, None), width, spread), ends, [width])


def halves(widths):
    return Work("sampled", lambda n: o.halves(n, widths), lambda spark, d, n, ks, every: workload.halves(every, widths), lambda spark, d, n, runs: runs.rows(slices.OTHERS, n).select(F.col("rk").alias("id"), F.col("k").alias("p")), widths, True)


def mixed_sql(queries: str) -> str:
    """Each query also counts under its own width, and one in four of a left end's widths as part of the mix."""
    return f"SELECT *, CAST(width AS VARCHAR) AS kind_of_range FROM ({queries}) UNION ALL SELECT filter_id, qid, workload, width, p, q, 'mixed' FROM ({queries}) WHERE {mix('qid', 77)} % 4 = 0"


def works_sql(works: list[Work], name: str) -> str:
    text = lambda v: f"'{v}'" if isinstance(v, str) else f"CAST({v} AS DOUBLE)"
    return " UNION ALL ".join(f"SELECT filter_id, qid * {len(works)} + {i} AS qid, {text(w.label)} AS workload, width, p, q FROM ({w.sql(name)})" for i, w in enumerate(works))


def works_rows(works: list[Work], spark, d, name, ks, every) -> DataFrame:
    parts = [w.make(spark, d, name, ks, every).select("filter_id", (F.col("qid") * len(works) + i).alias("qid"), F.lit(w.label).alias("workload"), "width", "p", "q") for i, w in enumerate(works)]
    return reduce(DataFrame.union, parts)


@dataclass(frozen=True)
class Arm:
    """A filter with its parameter: grid (cells a key), trie (suffix bits), ladder (bits per level) or bloom (bits a key)."""

    kind: str
    param: object
    s: int | None = 1000
    edge: str = "guard"
    beta: int = 100
    numeric: str = "exact"

    @property
    def codec(self) -> str:
        return "elias_fano" if self.kind == "grid/elias_fano" else "golomb"

    @property
    def label(self) -> str:
        return "/".join(f"{x:g}" for x in self.param) if isinstance(self.param, (list, tuple)) else str(self.param)

    def ctes(self, name: str, queries: str, where: str) -> dict[str, str]:
        """Ends in answers(..., maybe, truth) and size(bpk)."""
        if self.kind.startswith("grid"):
            out = o.filter_ctes(name, self.s, self.param, self.edge, where, self.numeric) | o.probe_ctes(queries, self.param, self.edge, self.numeric) | delta_ctes(self.param, self.beta)
            low = self.param.bit_length() - 1
            code = golomb_sql(self.param) if self.codec == "golomb" else f"SELECT seg, count(*) * {low + 1} + {-(-self.param * self.beta >> low)} AS nbits FROM seg GROUP BY 1"
            return out | {"code": code, "size": "SELECT round((sum(nbits) + 20 * count(*) + (SELECT count(*) * 192 + 64 FROM pieces)) / (SELECT count(*) FROM keys)::DOUBLE, 6) AS bpk FROM code"}
        if self.kind == "trie":
            t = baselines.trie_ctes(self.param, True, name) | {"keys": o.keys(name, where)}
            t = {"keys": t["keys"], "ranked": o.ranked(), "nb": t["nb"], "dep": t["dep"], "trie": t["trie"]} | baselines.range_answer_ctes(queries, baselines.TRIE_HIT)
            edges = "SELECT DISTINCT level, k >> (64 - 8 * level)::INT AS prefix FROM dep, (SELECT range AS level FROM range(1, 9)) WHERE level <= depth"
            return t | {"edges": edges, "size": f"SELECT round({self.param} + 10 * (SELECT count(*) FROM edges) / (SELECT count(*) FROM keys)::DOUBLE, 6) AS bpk"}
        if self.kind == "ladder":
            total = " + ".join(f"ceil((SELECT count(*) FROM keys) * {b}::DOUBLE)" for b in self.param if b)
            return baselines.ladder_ctes(list(self.param), queries, True, name, where) | {"size": f"SELECT round(({total}) / (SELECT count(*) FROM keys)::DOUBLE, 6) AS bpk"}
        h = bloom_point.hash_count(self.param)
        pos = lambda x: ", ".join(bloom_point.hash_text(x, i, "m") for i in range(h))
        return {"keys": o.keys(name, where), "ranked": o.ranked(), "sz": f"SELECT CAST(ceil(count(*) * {self.param}::DOUBLE) AS BIGINT) AS m FROM keys", "bits": f"SELECT DISTINCT unnest([{pos('k')}]) AS pos FROM keys, sz",
            "queries": queries, "truth": o.hit("queries", "keys", "k", "p", "q", "truth"), "hits": f"SELECT qid, bool_and(pos IN (SELECT pos FROM bits)) AS maybe FROM (SELECT qid, unnest([{pos('p')}]) AS pos FROM queries, sz) GROUP BY 1",
            "answers": "SELECT t.*, maybe FROM truth t JOIN hits USING (qid)", "size": "SELECT round(m / (SELECT count(*) FROM keys)::DOUBLE, 6) AS bpk FROM sz"}


def per_key(c):
    return F.round(c, 6).alias("bpk")


def grid_pass(arms: list[Arm], ks: DataFrame, qs: DataFrame, n: int, cuts: list) -> tuple[DataFrame, list[DataFrame]]:
    """Grids are built beside each other, as each is many small jobs, and packed ones answer in one pass over the queries."""

    def made(arm: Arm):
        f = build_filter(ks, arm.param, keys_per_piece=arm.s, edge=arm.edge, beta=arm.beta, codec=arm.codec, numeric=arm.numeric).stored()
        return f, probe.broadcast_filters(packed(f), ks.sparkSession)

    with ThreadPoolExecutor(AT_ONCE) as pool:
        filters = list(pool.map(made, arms))
    maybe = [probe.might_by_name(shared)("filter_id", F.col("p").cast("long"), F.col("q").cast("long")).alias(f"maybe_{i}") for i, (_, shared) in enumerate(filters) if shared is not None]
    rows = qs.join(F.broadcast(filters[0][0].meta.select("filter_id")), "filter_id", "left_semi").select(*qs.columns, *maybe)  # one filter
    for i, (f, shared) in enumerate(filters):
        if shared is None:
            rows = probe.probe_segment(f, rows).withColumnRenamed("maybe", f"maybe_{i}")
    return rows, [measure.space(f.segments, f.pieces).select("bpk") for f, _ in filters]


def trie_pass(arms: list[Arm], ks: DataFrame, qs: DataFrame, n: int, cuts: list) -> tuple[DataFrame, list[DataFrame]]:
    trie = stored(trie_range.depths(ks, cuts), "trie")
    space = stored(trie_range.space(trie), "space")  # suffixes don't change the prefixes
    return trie_range.probe_suffixes(trie, qs, [a.param for a in arms], cuts), [space.select(per_key((F.col("bits") + a.param * F.col("n")) / F.col("n"))) for a in arms]


def ladder_pass(arms: list[Arm], ks: DataFrame, qs: DataFrame, n: int, cuts: list) -> tuple[DataFrame, list[DataFrame]]:
    (arm,) = arms
    size = ks.groupBy("filter_id").agg(sum(F.ceil(F.count(F.lit(1)) * b) for b in arm.param if b).alias("m")).agg(per_key(F.sum("m") / n))
    return bloom_ladder.answer(ks, qs, list(arm.param)).withColumnRenamed("maybe", "maybe_0"), [size]


def bloom_pass(arms: list[Arm], ks: DataFrame, qs: DataFrame, n: int, cuts: list) -> tuple[DataFrame, list[DataFrame]]:
    (arm,) = arms
    bits = stored(bloom_point.build(ks, arm.param), "bloom")
    maybe = bloom_point.probe(bits, qs.select("filter_id", "qid", F.col("p").alias("x")), arm.param).select("qid", F.col("maybe").alias("maybe_0"))
    return qs.join(maybe, "qid"), [bits.agg(per_key(F.max("m") / n))]


PASSES = {"grid": grid_pass, "trie": trie_pass, "ladder": ladder_pass, "bloom": bloom_pass}


def passes(arms: list[Arm], n: int) -> list[tuple[str, list[Arm]]]:
    """Arms that are answered together: tries all, grids as many as a worker holds decoded, the others alone."""
    most = {"grid": max(1, probe.MOST_HELD // (BYTES_A_KEY * max(1, n))), "trie": len(arms)}
    out = []
    for family in PASSES:
        of = [a for a in arms if a.kind.split("/")[0] == family]
        step = most.get(family, 1)
        out += [(family, of[i : i + step]) for i in range(0, len(of), step)]
    return out


def rates_sql(name: str, arm: Arm, works: list[Work], where: str, by: tuple[str, ...], mixed: bool) -> str:
    base = works_sql(works, name)
    ctes = arm.ctes(name, mixed_sql(base) if mixed and arm.kind != "ladder" else base, where)
    if mixed and arm.kind == "ladder":  # one pass over the queries, which count twice where they are part of the mix
        ctes["answers"] = mixed_sql(f"SELECT filter_id, qid, workload, width, p, q, truth, maybe FROM ({ctes['answers']})").replace("SELECT filter_id, qid, workload, width, p, q, 'mixed'", "SELECT filter_id, qid, workload, width, p, q, truth, maybe, 'mixed'")
    return f"SELECT '{name}' AS keyset, '{arm.kind}' AS kind, '{arm.label}' AS param, bpk, f.* FROM ({o.chain(ctes, 'SELECT * FROM size, (' + o.fpr(', '.join(by)) + ') f')}) f"


def sliced(arm: Arm) -> bool:
    """Whether slices of ranks hold whole parts of the filter."""
    return arm.kind in ("trie", "bloom") or arm.kind.startswith("grid") and arm.s is not None and arm.numeric == "exact"


def rates_rows(spark, d, name: str, arms: list[Arm], works: list[Work], where: str, by: tuple[str, ...], mixed: bool) -> list[DataFrame]:
    """All arms of one key set in the columns of ``rates_sql``."""
    some = [a for a in arms if sliced(a)]
    found = slice_rates(spark, d, name, some, works, where, by, mixed) if some else []
    rest = arms if found is None else [a for a in arms if a not in some]
    return (found or []) + (joined_rates(spark, d, name, rest, works, where, by, mixed) if rest else [])


def slice_rates(spark, d, name: str, arms: list[Arm], works: list[Work], where: str, by: tuple[str, ...], mixed: bool) -> list[DataFrame] | None:
    """A table for each family of filters, all from one pass over keys and queries; None where slices don't serve."""
    arms = sorted(arms, key=lambda a: ["grid", "trie", "bloom"].index(a.kind.split("/")[0]))
    of = {f: [a for a in arms if a.kind.split("/")[0] == f] for f in ("grid", "trie", "bloom")}
    if KEYSETS[name].by or where not in ("true", o.HALF):
        return None
    halved, others = where == o.HALF, any(w.others for w in works)

    def side(k):
        half = workload.half_of(k) if halved or others else k
        return slices.KEYS * (half == 0 if halved else np.ones(len(k), bool)) + slices.OTHERS * ((half == 1) & others)

    runs = slices.sorted_runs(key_column(spark, d, KEYSETS[name]), load(spark, d, KEYSETS[name].table).count(), side)
    n = runs.n
    blooms = [(math.ceil(n * a.param), bloom_point.hash_count(a.param)) for a in of["bloom"]]
    if not n or blooms and (runs.low < 0 or max(blooms)[0] > 8 * probe.MOST_BROADCAST or sum(m for m, _ in blooms) > 8 * probe.MOST_HELD):
        return None
    ends = reduce(DataFrame.union, [w.ends(spark, d, name, runs).select(F.lit(i).alias("work"), "id", "p") for i, w in enumerate(works)])
    widths = [sorted(w.widths) for w in works]
    built = [Settings(a.param, a.beta, a.codec, a.s, edge=a.edge) for a in of["grid"]]
    sums = slices.sums(spark, runs, ends, widths, built, [a.param for a in of["trie"]], blooms, 77 if mixed else None)
    kinds = [(i, v, w.label, *((x,) if not mixed else (str(x),))) for i, w in enumerate(works) for v, x in enumerate([*widths[i], *(["mixed"] if mixed else [])])]
    of_label = "string" if isinstance(works[0].label, str) else "double"
    kinds = spark.createDataFrame(kinds, f"work int, kind int, workload {of_label}, {'kind_of_range string' if mixed else 'width long'}")
    bits, out = F.col("bits"), []
    for family, part in of.items():
        if not part:
            continue
        first, names = arms.index(part[0]), []
        for i, a in enumerate(part):
            if family == "grid":
                size = bits + F.col("parts") * META_BITS + measure.PIECE_BITS * max(1, -(-(n - 1) // a.s)) + 64
            else:
                size = trie_range.EDGE_BITS * bits + a.param * n if family == "trie" else F.lit(math.ceil(n * a.param))
            rows = sums.where((F.col("arm") == first + i) & (F.col("work") == -1)) if family != "bloom" else spark.range(1)
            names.append(rows.select(F.lit(first + i).alias("arm"), F.lit(name).alias("keyset"), F.lit(a.kind).alias("kind"), F.lit(a.label).alias("param"), per_key(size / n)))
        rates = sums.where(F.col("work") >= 0).join(F.broadcast(kinds), ["work", "kind"]).drop("kind")
        rates = rates.join(F.broadcast(reduce(DataFrame.union, names)), "arm")  # one row a filter
        counts = ("queries", "empty", "false_positives", "false_negatives")
        rates = rates.groupBy("arm", "keyset", "kind", "param", "bpk", *by).agg(*[F.sum(c).alias(c) for c in counts])
        fpr = F.round(F.col("false_positives") / F.nullif(F.col("empty"), F.lit(0)), 9).alias("fpr")
        out.append(rates.select("keyset", "kind", "param", "bpk", F.col("bpk").alias("bpk_1"), *by, *counts, fpr))  # its SQL gives bpk twice
    return out


def joined_rates(spark, d, name: str, arms: list[Arm], works: list[Work], where: str, by: tuple[str, ...], mixed: bool) -> list[DataFrame]:
    """Arms that slices don't hold: keys, queries and their truth are made once, and joined."""
    every = stored(keys(spark, d, name), "keys")  # before the filter, which would repeat a key's expression many times
    ks = every if where == "true" else stored(every.where(spark_text(where)), "keys")
    n = ks.count()
    # Dealt anew: what follows a window over few ranges would else run in as few tasks.
    deal = lambda rows: rows.repartition(max(1, n // ROWS_A_RANGE) * spark.sparkContext.defaultParallelism)
    raw = stored(deal(works_rows(works, spark, d, name, ks, every)), "ranges")
    both = ks.select("k").union(raw.select("q"))
    cuts = splitters(both, "k", max(LEAST_ROWS, min(ROWS_A_RANGE, both.count() // TASKS)))
    qs = stored(deal(exact.exact_truth(raw, ks, cuts)), "queries")
    out = []
    for family, part in passes(arms, n):
        answers, sizes = PASSES[family](part, ks, qs, n, cuts)
        if mixed:
            width = F.col("width").cast("string")
            kinds = F.when(F.expr(spark_text(f"{mix('qid', 77)} % 4 = 0")), F.array(width, F.lit("mixed"))).otherwise(F.array(width))
            answers = answers.withColumn("kind_of_range", F.explode(kinds))
        rates = measure.fpr_of(answers, [f"maybe_{i}" for i in range(len(part))], *by)
        names = [s.select(F.lit(i).alias("nth"), F.lit(name).alias("keyset"), F.lit(a.kind).alias("kind"), F.lit(a.label).alias("param"), "bpk") for i, (a, s) in enumerate(zip(part, sizes))]
        rates = rates.join(F.broadcast(reduce(DataFrame.union, names)), "nth")  # one row a filter
        out.append(rates.select("keyset", "kind", "param", "bpk", F.col("bpk").alias("bpk_1"), *[c for c in rates.columns if c not in ("nth", "keyset", "kind", "param", "bpk")]))  # its SQL gives bpk twice
    return out


def experiment(name: str, keysets: dict[str, list[Arm]], works, where: str = "true", by: tuple[str, ...] = ("workload", "width"), mixed: bool = False):
    """Registers a query of rates: for each key set its arms under all works. works may be a function of the key set."""
    of = works if callable(works) else lambda n: works
    if mixed:
        by = ("workload", "kind_of_range")
    sql = " UNION ALL ".join(rates_sql(n, a, of(n), where, by, mixed) for n, arms in keysets.items() for a in arms)

    @query(name, sql)
    def run(spark, d):
        return reduce(DataFrame.union, [r for n, arms in keysets.items() for r in rates_rows(spark, d, n, arms, of(n), where, by, mixed)])

    return run


def grids(bits, kind="grid", s=1000, **more):
    """Grid arms that fit budgets of so many bits a key."""
    return [Arm(kind, k_for_budget(b, keys_per_piece=s), s, **more) for b in bits]


def ladder(bits: float, levels: int = 9):
    """Four fifths of the bits at the bottom, the rest at the middle level."""
    return Arm("ladder", tuple([bits * 0.8, *[0.0] * (levels // 2 - 1), bits * 0.2]))


TRIES = [Arm("trie", s) for s in (0, 2, 4, 5, 8)]
FULL = [*grids((8, 10, 12, 14, 15, 16, 18, 20)), *grids((14, 16), "grid/elias_fano"), *TRIES]
experiment("w1_synthetic_pareto", {"uni50": FULL, "norm": FULL}, [uniform50([0, 16, 64, 256]), exponential([0, 16, 64, 256])], mixed=True)
experiment("w1_ladder_pareto", {"uni50": [ladder(b) for b in (10, 15, 20)]}, [uniform50([0, 16, 64])], mixed=True)
experiment("w1_point_panel", {"uni50": [*grids((8, 10, 12, 14, 16)), *[Arm("bloom", float(b)) for b in (8, 10, 12, 14, 16)]]}, [uniform50([0])])
experiment("w2_real_pareto", {n: [*grids((8, 10, 12, 14), s=100), *TRIES[::2]] for n in ("time", "cell", "ids")}, [halves([0, 256])], where=o.HALF)
experiment("w2_real_ladder", {n: [ladder(12), ladder(16)] for n in ("time", "ids")}, [halves([0, 16])], where=o.HALF)
DEGREES = (0.0, 0.2, 0.4, 0.6, 0.8, 1.0)
SPREAD = {"uni50": 42, "time": 34}
experiment("w3_correlation", {n: [*grids((15,)), Arm("trie", 4)] for n in SPREAD}, lambda n: [correlated(g, w, SPREAD[n]) for g in DEGREES for w in (1, 256)])
experiment("w3_correlation_ladder", {n: [ladder(15)] for n in SPREAD}, lambda n: [correlated(g, 1, SPREAD[n]) for g in DEGREES])
experiment("w4_range_width", {"uni50": [*grids((15, 16)), Arm("trie", 4), Arm("trie", 5)]}, [uniform50([10**i for i in range(7)])])
experiment("w4_range_width_ladder", {"uni50": [ladder(15)]}, [uniform50([1, 10, 100])])
experiment("w18_ablation_grid", {"price": [Arm("grid", k, 150) for k in (4, 16, 64, 256, 1024)]}, [uniform([0, 16])])
experiment("w18_ablation_pieces", {"exp": [Arm("grid", 16, s) for s in (50, 150, 1000, None)]}, [uniform([0])])
experiment("w18_ablation_edge", {"price": [Arm("grid", 16, 150, e) for e in ("clamp", "guard")]}, [uniform([0], -40_000_000, 130_000_000)])
experiment("w18_ablation_codec", {"uni50": [Arm(c, k) for c in ("grid", "grid/elias_fano") for k in (16, 100, 256, 1024)]}, [uniform50([0, 256])])
experiment("w18_ablation_beta", {"uni50": [Arm("grid", 256, beta=b) for b in (10, 20, 50, 100, 200)]}, [uniform50([0, 256])])
experiment("w18_ablation_numeric", {"price": [Arm("grid", 64, 150, numeric=m) for m in ("exact", "double")]}, [uniform([0, 16])])
experiment("w_float_keys", {n: [Arm("grid", 64, 50), Arm("trie", 4)] for n in ("float_balance", "float_price", "float_vector")}, [halves([0, 1 << 40])], where=o.HALF)


@query("w1_point_cuckoo")
def w1_point_cuckoo(spark, d):
    """The point panel's cuckoo filter: rate and measured bits a key; its fingerprints have no SQL form."""
    ks = stored(keys(spark, d, "uni50"), "keys")
    qs = exact.exact_truth(works_rows([uniform50([0])], spark, d, "uni50", ks, ks), ks).select("filter_id", "qid", "truth", F.col("p").alias("x"))
    shards, out = cuckoo_point.shards_for(ks), []
    for bits in (8, 10, 12, 14, 16):
        tables = stored(cuckoo_point.build(ks, bits, shards), "cuckoo")
        rates = measure.fpr(cuckoo_point.probe(tables, qs, bits, shards))
        size = tables.agg(F.round(F.sum(F.col("buckets") * cuckoo_point.SLOTS) * bits / F.sum("n"), 6).alias("bpk"))
        out.append(rates.crossJoin(F.broadcast(size)).select(F.lit("cuckoo").alias("kind"), F.lit(bits).alias("param"), "bpk", *rates.columns))  # one row each
    return reduce(DataFrame.union, out)


PARETO = [*grids((10, 14, 16)), *TRIES[::2]]


@query("measure_pareto", f"WITH r AS ({' UNION ALL '.join(rates_sql('uni50', a, [uniform50([0, 256])], 'true', ('width',), False) for a in PARETO)}) SELECT kind, param, width, bpk, fpr FROM r WHERE NOT EXISTS (SELECT 1 FROM r b WHERE b.width = r.width AND b.bpk <= r.bpk AND b.fpr <= r.fpr AND (b.bpk < r.bpk OR b.fpr < r.fpr))")
def measure_pareto(spark, d):
    """Measured sizes and rates; a filter stays when none is smaller and better at its width."""
    rows = reduce(DataFrame.union, rates_rows(spark, d, "uni50", PARETO, [uniform50([0, 256])], "true", ("width",), False))
    return measure.pareto(stored(rows, "rates"), "width").select("kind", "param", "width", "bpk", "fpr")


ANALYTIC = [Arm("grid", k) for k in (16, 64, 256, 1024)]
WILSON = "((false_positives + 1.9208::DOUBLE) / empty / (1 + 3.8416::DOUBLE / empty)) {sign} 1.96::DOUBLE / (1 + 3.8416::DOUBLE / empty) * sqrt(false_positives / empty::DOUBLE * (1 - false_positives / empty::DOUBLE) / empty + 3.8416::DOUBLE / (4.0 * empty * empty))"


@query("measure_analytic", f"WITH r AS ({' UNION ALL '.join(rates_sql('uni50', a, [uniform50([0])], 'true', ('width',), False) for a in ANALYTIC)}) SELECT CAST(param AS BIGINT) AS grid, round(1 / param::DOUBLE, 9) AS predicted_fpr, round(1 - exp(-1 / param::DOUBLE), 9) AS occupancy, fpr AS observed_fpr, round({WILSON.format(sign='-')}, 9) AS low, round({WILSON.format(sign='+')}, 9) AS high, round(2.392::DOUBLE + log2(param::DOUBLE), 6) AS predicted_bpk, bpk AS observed_bpk FROM r")
def measure_analytic(spark, d):
    """Predicted rate and size beside those of built filters, with the interval of the measured rate."""
    rows = reduce(DataFrame.union, rates_rows(spark, d, "uni50", ANALYTIC, [uniform50([0])], "true", ("width",), False))
    grid = F.col("param").cast("double")
    low, high = measure.wilson(F.col("false_positives"), F.col("empty"))
    return rows.select(grid.cast("long").alias("grid"), F.round(1 / grid, 9).alias("predicted_fpr"), F.round(1 - F.exp(-1 / grid), 9).alias("occupancy"), F.col("fpr").alias("observed_fpr"), F.round(low, 9).alias("low"), F.round(high, 9).alias("high"), F.round(F.lit(2.392) + F.log2(grid), 6).alias("predicted_bpk"), F.col("bpk").alias("observed_bpk"))
