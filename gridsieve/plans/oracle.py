"""DuckDB SQL text that answers independently what the engine computes: chains of common table expressions."""

from __future__ import annotations

from ..functions.keyspace import KEYSETS, P, mix, uniform50

WIDE = "HUGEINT"


def chain(ctes: dict[str, str], select: str) -> str:
    return "WITH " + ",\n".join(f"{k} AS ({v})" for k, v in ctes.items()) + "\n" + select


def keys(name: str, where: str = "true") -> str:
    k = KEYSETS[name]
    fid = f"CAST({k.by} AS VARCHAR)" if k.by else f"'{k.name}'"
    return f"SELECT filter_id, k, count(*) AS mult FROM (SELECT {fid} AS filter_id, {k.duck_expr} AS k FROM {k.table}) WHERE k IS NOT NULL AND ({where}) GROUP BY 1, 2"


def ranked(src: str = "keys") -> str:
    return f"SELECT filter_id, k, row_number() OVER (PARTITION BY filter_id ORDER BY k) - 1 AS rk, count(*) OVER (PARTITION BY filter_id) AS n FROM {src}"


def pieces(s: int | None, src: str = "ranked") -> str:
    knot = "rk = 0 OR rk = n - 1" if s is None else f"rk % {s} = 0 OR rk = n - 1"
    return f"""SELECT filter_id, n, x0, c0, coalesce(x1, x0) AS x1, coalesce(c1, c0) AS c1, piece FROM (
        SELECT filter_id, n, k AS x0, rk AS c0, lead(k) OVER w AS x1, lead(rk) OVER w AS c1, row_number() OVER w - 1 AS piece
        FROM {src} WHERE {knot} WINDOW w AS (PARTITION BY filter_id ORDER BY rk)) WHERE x1 IS NOT NULL OR piece = 0"""


def ends(src: str = "pieces") -> str:
    return f"SELECT filter_id, min(x0) AS lo, max(x1) AS hi, max(n) AS fn FROM {src} GROUP BY 1"


def place(src: str, at: str, out: str, grid, edge: str = "clamp", model: str = "pieces", hull: str = "ends", numeric: str = "exact") -> str:
    left, right = ("0", f"e.fn * {grid} - 1") if edge == "clamp" else ("-1", f"e.fn * {grid}")
    far = lambda a, b: f"(CAST({a} AS {WIDE}) - {b})"
    inside = f"p.c0 * {grid} + {far(f's.{at}', 'p.x0')} * (p.c1 - p.c0) * {grid} // greatest({far('p.x1', 'p.x0')}, 1)"
    if numeric == "double":
        inside = f"least(p.c1 * {grid}, p.c0 * {grid} + floor(CAST({far(f's.{at}', 'p.x0')} AS DOUBLE) * ((p.c1 - p.c0) * CAST({grid} AS DOUBLE) / CASE WHEN p.x1 > p.x0 THEN CAST({far('p.x1', 'p.x0')} AS DOUBLE) ELSE 1.0::DOUBLE END)))"
    return f"""SELECT s.*, CAST(CASE WHEN s.{at} < e.lo THEN {left} WHEN s.{at} > e.hi THEN {right} ELSE {inside} END AS BIGINT) AS {out}
        FROM {src} s JOIN {hull} e ON s.filter_id = e.filter_id ASOF LEFT JOIN {model} p ON s.filter_id = p.filter_id AND s.{at} >= p.x0"""


def ones(src: str = "kpos") -> str:
    return f"SELECT filter_id, pos, CAST(count(*) AS INTEGER) AS mult FROM {src} GROUP BY 1, 2"


def hit(src: str, table: str = "ones", col: str = "pos", low: str = "a", high: str = "b", out: str = "maybe") -> str:
    return f"SELECT q.*, coalesce(o.{col} >= q.{low} AND q.p <= q.q, false) AS {out} FROM {src} q ASOF LEFT JOIN {table} o ON q.filter_id = o.filter_id AND q.{high} >= o.{col}"


def filter_ctes(name: str, s: int | None, grid: int, edge: str = "clamp", where: str = "true", numeric: str = "exact") -> dict[str, str]:
    return {"keys": keys(name, where), "ranked": ranked(), "pieces": pieces(s), "ends": ends(), "kpos": place("(SELECT filter_id, k FROM keys)", "k", "pos", grid, edge, numeric=numeric), "ones": ones()}


def probe_ctes(queries: str, grid: int, edge: str = "clamp", numeric: str = "exact") -> dict[str, str]:
    return {
        "queries": queries,
        "pa": place("queries", "p", "a", grid, edge, numeric=numeric),
        "pb": place("pa", "q", "b", grid, edge, numeric=numeric),
        "truth": hit("pb", "keys", "k", "p", "q", "truth"),
        "answers": hit("truth"),
    }


def fpr(by: str = "", src: str = "answers") -> str:
    group, cols = (f"GROUP BY {by}", f"{by}, ") if by else ("", "")
    return f"""SELECT {cols}count(*) AS queries, count(*) FILTER (NOT truth) AS empty, count(*) FILTER (maybe AND NOT truth) AS false_positives,
        count(*) FILTER (truth AND NOT maybe) AS false_negatives,
        round(count(*) FILTER (maybe AND NOT truth) / nullif(count(*) FILTER (NOT truth), 0)::DOUBLE, 9) AS fpr FROM {src} {group}"""


def widths_of(widths: list[int], name: str = "w") -> str:
    return "(VALUES " + ", ".join(f"({w})" for w in widths) + f") {name}(width)"


def ids(m: int | None) -> str:
    """0..m-1, or a number for each order."""
    return f"(SELECT range AS id FROM range({m}))" if m is not None else "(SELECT row_number() OVER () - 1 AS id FROM orders)"


def uniform(name: str, m: int | None, widths: list[int], low: int | None = None, span: int | None = None, salt: int = 5) -> str:
    """Left ends uniform over the keys' hull, or over [low, low + span); every width for every left end."""
    hull = f"(SELECT {low} AS lo, {span} AS span)" if span is not None else "(SELECT min(k) AS lo, max(k) - min(k) + 1 AS span FROM keys)"
    return f"SELECT '{name}' AS filter_id, qid, width, p, p + width AS q FROM (SELECT id * {len(widths)} + i AS qid, width, {uniform_text(salt)} AS p FROM {ids(m)}, {hull}, (SELECT width, row_number() OVER (ORDER BY width) - 1 AS i FROM {widths_of(widths)}))"


def uniform_text(salt: int) -> str:
    """lo + u * span / P in 64-bit integers, with fine values between the steps of wide spans."""
    u, v = mix("id", 60 + salt), mix("id", 61 + salt)
    return f"(lo + least(span - 1, {u} * (span // {P}) + {u} * (span % {P}) // {P} + {v} % (span // {P} + 1)))"


def uniform50_queries(name: str, m: int | None, widths: list[int]) -> str:
    return f"SELECT '{name}' AS filter_id, qid, width, p, p + width AS q FROM (SELECT id * {len(widths)} + i AS qid, width, {uniform50('id', 9)} AS p FROM {ids(m)}, (SELECT width, row_number() OVER (ORDER BY width) - 1 AS i FROM {widths_of(widths)}))"


def correlated(name: str, m: int | None, width: int, spread: int) -> str:
    return f"""SELECT filter_id, qid, CAST({width} AS BIGINT) AS width, p, p + {width} AS q FROM (SELECT r.filter_id, id AS qid, r.k + 1 + {mix("id", 71)} % {1 << min(spread, 30)} * {1 << max(0, spread - 30)} AS p
        FROM {ids(m)} JOIN ranked r ON r.rk = {mix("id", 70)} % r.n)"""


def exponential(name: str, widths: list[int], low: int = 0, span: int = 1 << 50) -> str:
    return f"SELECT '{name}' AS filter_id, qid, width, p, p + width AS q FROM (SELECT event_id * {len(widths)} + i AS qid, width, {low} + CAST(round(value * 100) AS BIGINT) * {span // 50000} + {mix('event_id', 73)} % {max(1, span // 50000)} AS p FROM events, (SELECT width, row_number() OVER (ORDER BY width) - 1 AS i FROM {widths_of(widths)}))"


def halves(name: str, widths: list[int]) -> str:
    """Left ends from the keys of the other half."""
    numbered = f"SELECT filter_id, k, row_number() OVER (PARTITION BY filter_id ORDER BY k) - 1 AS id FROM ({keys(name, HALF_OTHER)})"
    return f"SELECT filter_id, id * {len(widths)} + i AS qid, width, k AS p, k + width AS q FROM ({numbered}), (SELECT width, row_number() OVER (ORDER BY width) - 1 AS i FROM {widths_of(widths)})"


HALF = f"{mix(f'(k % {P})', 80)} % 2 = 0"
HALF_OTHER = f"{mix(f'(k % {P})', 80)} % 2 = 1"
