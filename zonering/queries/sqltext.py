"""SQL for DuckDB, built apart from the library: cells, trees by counting, owners by nearest key."""

from __future__ import annotations

from ..functions.space import Space
from ..sources.planes import PLANES

SOURCES = {
    "events": "SELECT * FROM events",
    "fine": "SELECT * FROM events",
    "lines": "SELECT * FROM lineitem",
    "ties": "SELECT * FROM lineitem",
    "orders": "SELECT * FROM orders",
    "parts": "SELECT * FROM part",
    "texts": "SELECT doc_id, lang, n_chars FROM documents",
    "cube": "SELECT vec_id, label, CAST(embedding[1] AS DOUBLE) AS e1, CAST(embedding[2] AS DOUBLE) AS e2, CAST(embedding[3] AS DOUBLE) AS e3 FROM embeddings",
    "sky": "SELECT vec_id, label, round(degrees(atan2(CAST(embedding[2] AS DOUBLE), CAST(embedding[1] AS DOUBLE))) + CASE WHEN degrees(atan2(CAST(embedding[2] AS DOUBLE), CAST(embedding[1] AS DOUBLE))) < 0 THEN 360 ELSE 0 END, 9) % 360 AS ra, round(degrees(asin(CAST(embedding[3] AS DOUBLE) / sqrt(CAST(embedding[1] AS DOUBLE) * CAST(embedding[1] AS DOUBLE) + CAST(embedding[2] AS DOUBLE) * CAST(embedding[2] AS DOUBLE) + CAST(embedding[3] AS DOUBLE) * CAST(embedding[3] AS DOUBLE)))), 9) AS \"dec\" FROM embeddings",
    "accounts": "SELECT c_custkey AS obj_id, 'c' AS archive, CAST(c_nationkey AS DOUBLE) AS x, c_acctbal AS y FROM customer UNION ALL SELECT s_suppkey, 's', CAST(s_nationkey AS DOUBLE), s_acctbal FROM supplier",
}


def cell(dim, bits: int) -> str:
    n = 1 << bits
    if dim.days:
        return f"greatest(0, least({n - 1}, ((epoch_us({dim.expr}) - epoch_us(TIMESTAMP '{dim.lo}')) * {n}) // {dim.micros}))"
    lo, hi = f"CAST({dim.lo} AS DOUBLE)", f"CAST({dim.hi} AS DOUBLE)"
    name = '"dec"' if dim.expr == "dec" else dim.expr
    return f"CAST(least(greatest(floor((least(greatest(CAST({name} AS DOUBLE), {lo}), {hi}) - {lo}) / ({hi} - {lo}) * {n}), 0), {n - 1}) AS BIGINT)"


def curve(d: int, bits: int) -> str:
    return " | ".join(f"(((c{i} >> {b}) & 1) << {b * d + i})" for b in range(bits) for i in range(d))


def unzip(z: str, i: int, d: int, bits: int) -> str:
    return "(" + " | ".join(f"((({z} >> {b * d + i}) & 1) << {b})" for b in range(bits)) + ")"


def points(plane: str, name: str = "pts", where: str = "") -> str:
    """A CTE of the plane's rows with cells and z."""
    space: Space = PLANES[plane][0]
    cells = ", ".join(f"{cell(d, space.bits)} AS c{i}" for i, d in enumerate(space.dims))
    return f"{name} AS (SELECT *, {curve(space.d, space.bits)} AS z FROM (SELECT *, {cells} FROM ({SOURCES[plane]}){' WHERE ' + where if where else ''}))"


def tree(plane: str, target: int | None = None, threshold: int | None = None, pts: str = "pts", p: str = "", count: str = "count(*)") -> str:
    """CTEs of a midpoint tree over ``pts``: {p}leaf (region_id, depth, prefix, z_lo, z_hi, lo and hi of each dimension, n). count: what a row weighs."""
    s: Space = PLANES[plane][0]
    d, bits = s.d, s.bits
    pick = f"n > {threshold}" if threshold is not None else f"rk <= {(target - 1) // ((1 << d) - 1)}"
    lows = ", ".join(f"{unzip('z_lo', i, d, bits)} AS lo{i}, {unzip('z_lo', i, d, bits)} + (1 << ({bits} - {p}lf.depth)) AS hi{i}" for i in range(d))
    return f"""
{p}cc AS (SELECT z, CAST({count} AS BIGINT) AS n FROM {pts} WHERE z IS NOT NULL GROUP BY z),
{p}lv AS (SELECT CAST(l AS INTEGER) AS depth, z >> CAST({d} * ({bits} - l) AS BIGINT) AS prefix, CAST(sum(n) AS BIGINT) AS n FROM {p}cc, range(0, {bits + 1}) g(l) GROUP BY ALL),
{p}inn AS (SELECT depth, prefix FROM (SELECT *, row_number() OVER (ORDER BY n DESC, depth, prefix << CAST({d} * ({bits} - depth) AS BIGINT)) AS rk FROM {p}lv WHERE depth < {bits} AND n >= 2) WHERE {pick}),
{p}ch AS (SELECT depth + 1 AS depth, prefix * {1 << d} + j AS prefix FROM {p}inn, range(0, {1 << d}) g(j) UNION ALL SELECT 0, 0 WHERE NOT EXISTS (SELECT 1 FROM {p}inn)),
{p}lf AS (SELECT {p}ch.depth, {p}ch.prefix, {p}ch.prefix << CAST({d} * ({bits} - {p}ch.depth) AS BIGINT) AS z_lo, ({p}ch.prefix + 1) << CAST({d} * ({bits} - {p}ch.depth) AS BIGINT) AS z_hi FROM {p}ch LEFT JOIN {p}inn ON {p}inn.depth = {p}ch.depth AND {p}inn.prefix = {p}ch.prefix WHERE {p}inn.depth IS NULL),
{p}leaf AS (SELECT row_number() OVER (ORDER BY z_lo) - 1 AS region_id, {p}lf.depth, {p}lf.prefix, z_lo, z_hi, {lows}, coalesce({p}lv.n, 0) AS n FROM {p}lf LEFT JOIN {p}lv ON {p}lv.depth = {p}lf.depth AND {p}lv.prefix = {p}lf.prefix)"""


def regions(pts: str = "pts", p: str = "") -> str:
    return f"{p}reg AS (SELECT {pts}.*, region_id FROM {pts} JOIN {p}leaf ON z >= z_lo AND z < z_hi)"


def peers(n: int, name: str = "peers", extra: str = "") -> str:
    more = f" UNION ALL SELECT '{extra}'" if extra else ""
    return f"{name} AS (SELECT peer, CAST('0x' || substr(md5(peer), 1, 8) AS BIGINT) AS peer_key FROM (SELECT 'peer-' || i AS peer FROM range(0, {n}) g(i){more}))"


def owners(p: str = "", peers_: str = "peers", name: str = "own", key: str = "region_id * 4294967296 // (SELECT count(*) FROM {p}leaf)") -> str:
    key = key.format(p=p)
    return f"{name} AS (SELECT region_id, region_key, peer, dist FROM (SELECT *, row_number() OVER (PARTITION BY region_id ORDER BY dist, peer_key) AS rk FROM (SELECT region_id, region_key, peer, peer_key, least(abs(region_key - peer_key), 4294967296 - abs(region_key - peer_key)) AS dist FROM (SELECT region_id, {key} AS region_key FROM {p}leaf), {peers_})) WHERE rk = 1)"


def boxes(half: int, every: int = 50) -> str:
    """Boxes around every event whose id ``every`` divides."""
    return f"qb AS (SELECT event_id AS query_id, greatest(c0 - {half}, 0) AS q0, least(c0 + {half}, 1024) AS h0, greatest(c1 - {half}, 0) AS q1, least(c1 + {half}, 1024) AS h1 FROM pts WHERE event_id % {every} = 0)"


OVERLAP = "lo0 < h0 AND q0 < hi0 AND lo1 < h1 AND q1 < hi1"


def hits(name: str = "s", p: str = "", own: str = "own") -> str:
    return f"{name} AS (SELECT query_id, {p}leaf.region_id, peer FROM qb JOIN {p}leaf ON {OVERLAP} JOIN {own} ON {own}.region_id = {p}leaf.region_id)"


def median(plane: str, target: int | None = None, threshold: int | None = None, pts: str = "pts", p: str = "", levels: int = 9) -> str:
    """CTEs of a median tree of a plane of two dimensions: {p}leaf (region_id, depth, prefix, lo0, hi0, lo1, hi1, n). Level by level, as deep as ``levels``."""
    side = 1 << PLANES[plane][0].bits
    out = [
        f"{p}k0 AS MATERIALIZED (SELECT c0, c1, count(*) AS n, CAST(0 AS BIGINT) AS prefix FROM {pts} WHERE z IS NOT NULL GROUP BY c0, c1)",
        f"{p}g0 AS MATERIALIZED (SELECT 0 AS depth, CAST(0 AS BIGINT) AS prefix, CAST(0 AS BIGINT) AS lo0, CAST({side} AS BIGINT) AS hi0, CAST(0 AS BIGINT) AS lo1, CAST({side} AS BIGINT) AS hi1, CAST(coalesce(sum(n), 0) AS BIGINT) AS n FROM {p}k0)",
    ]
    able = "n >= 2 AND hi0 - lo0 >= 2 AND hi1 - lo1 >= 2"
    for x in range(levels):
        middle = lambda c: f"(SELECT prefix, min({c}) AS m FROM (SELECT prefix, {c}, 2 * sum(w) OVER (PARTITION BY prefix ORDER BY {c}) >= sum(w) OVER (PARTITION BY prefix) AS half FROM (SELECT prefix, {c}, sum(n) AS w FROM {p}k{x} GROUP BY ALL)) WHERE half GROUP BY prefix)"
        cut = lambda m, i: f"CASE WHEN {m}.m + 1 < hi{i} THEN {m}.m + 1 ELSE (lo{i} + hi{i}) // 2 END AS s{i}"
        out += [
            f"{p}s{x} AS MATERIALIZED (SELECT g.*, {cut('a', 0)}, {cut('b', 1)} FROM {p}g{x} g JOIN {middle('c0')} a USING (prefix) JOIN {middle('c1')} b USING (prefix) WHERE {able})",
            f"{p}k{x + 1} AS MATERIALIZED (SELECT c0, c1, k.n, prefix * 4 + CASE WHEN c0 >= s0 THEN 1 ELSE 0 END + CASE WHEN c1 >= s1 THEN 2 ELSE 0 END AS prefix FROM {p}k{x} k JOIN {p}s{x} USING (prefix))",
            f"{p}g{x + 1} AS MATERIALIZED (SELECT {x + 1} AS depth, prefix * 4 + j AS prefix, CASE WHEN j & 1 = 1 THEN s0 ELSE lo0 END AS lo0, CASE WHEN j & 1 = 1 THEN hi0 ELSE s0 END AS hi0, CASE WHEN j & 2 = 2 THEN s1 ELSE lo1 END AS lo1, CASE WHEN j & 2 = 2 THEN hi1 ELSE s1 END AS hi1, CAST(coalesce(c.n, 0) AS BIGINT) AS n FROM {p}s{x} s CROSS JOIN range(0, 4) g(j) LEFT JOIN (SELECT prefix AS q, sum(n) AS n FROM {p}k{x + 1} GROUP BY prefix) c ON q = prefix * 4 + j)",
        ]
    pick = f"n > {threshold}" if threshold is not None else f"rk <= {(target - 1) // 3}"
    every = " UNION ALL ".join(f"SELECT * FROM {p}g{x}" for x in range(levels + 1))
    out += [
        f"{p}nodes AS MATERIALIZED ({every})",
        f"{p}inn AS (SELECT depth, prefix FROM (SELECT *, row_number() OVER (ORDER BY n DESC, depth, lo1, lo0) AS rk FROM {p}nodes WHERE {able}) WHERE {pick})",
        f"{p}leaf AS MATERIALIZED (SELECT row_number() OVER (ORDER BY prefix << (2 * ({levels} - depth))) - 1 AS region_id, * FROM {p}nodes x WHERE NOT EXISTS (SELECT 1 FROM {p}inn i WHERE i.depth = x.depth AND i.prefix = x.prefix) AND (depth = 0 OR EXISTS (SELECT 1 FROM {p}inn i WHERE i.depth = x.depth - 1 AND i.prefix = x.prefix >> 2)))",
    ]
    return ",\n".join(out)


def uniform(plane: str, depth: int, pts: str = "pts", p: str = "") -> str:
    """{p}leaf of all boxes of one level of a plane of two dimensions."""
    bits = PLANES[plane][0].bits
    lows = ", ".join(f"{unzip('z_lo', i, 2, bits)} AS lo{i}, {unzip('z_lo', i, 2, bits)} + {1 << bits - depth} AS hi{i}" for i in (0, 1))
    shift = 2 * (bits - depth)
    return f"{p}leaf AS MATERIALIZED (SELECT region_id, {lows}, coalesce(n, 0) AS n FROM (SELECT k AS region_id, k << {shift} AS z_lo FROM range(0, {1 << 2 * depth}) g(k)) LEFT JOIN (SELECT z >> {shift} AS region_id, count(*) AS n FROM {pts} GROUP BY ALL) USING (region_id))"


def slabs(plane: str, leaves: int, pts: str = "pts", p: str = "") -> str:
    """{p}leaf of slabs of about equally many rows along dimension 0: cells in order, a cut behind the one with which the slabs so far have their share."""
    side = 1 << PLANES[plane][0].bits
    return f"""{p}by AS MATERIALIZED (SELECT c0, n, row_number() OVER (ORDER BY c0) AS i, sum(n) OVER (ORDER BY c0) AS upto, sum(n) OVER () AS whole FROM (SELECT c0, count(*) AS n FROM {pts} WHERE z IS NOT NULL GROUP BY c0)),
{p}cut AS (WITH RECURSIVE w AS (SELECT CAST(0 AS BIGINT) AS i, CAST(0 AS BIGINT) AS slab, CAST(0 AS BIGINT) AS cuts, CAST(-1 AS BIGINT) AS c0 UNION ALL SELECT b.i, w.cuts, w.cuts + CASE WHEN b.upto * {leaves} >= b.whole * (w.cuts + 1) AND b.c0 + 1 < {side} AND w.cuts < {leaves} - 1 THEN 1 ELSE 0 END, b.c0 FROM w JOIN {p}by b ON b.i = w.i + 1) SELECT * FROM w WHERE i > 0),
{p}edge AS (SELECT cuts AS region_id, c0 + 1 AS lo0 FROM {p}cut WHERE cuts > slab UNION ALL SELECT 0, 0),
{p}leaf AS MATERIALIZED (SELECT region_id, lo0, coalesce(lead(lo0) OVER (ORDER BY region_id), {side}) AS hi0, 0 AS lo1, {side} AS hi1, coalesce(n, 0) AS n FROM {p}edge LEFT JOIN (SELECT slab AS region_id, CAST(sum(n) AS BIGINT) AS n FROM {p}cut JOIN {p}by USING (i) GROUP BY slab) USING (region_id))"""


def hilbert(leaf: str, bits: int = 10) -> str:
    """Rows of ``leaf`` with the least Hilbert position of their corners, as ``h``."""
    q = f"SELECT region_id AS old_id, depth, prefix, lo0, hi0, lo1, hi1, n, CASE WHEN j & 1 = 1 THEN hi0 - 1 ELSE lo0 END AS x, CASE WHEN j & 2 = 2 THEN hi1 - 1 ELSE lo1 END AS y, CAST(0 AS BIGINT) AS h FROM {leaf}, range(0, 4) g(j)"
    for b in reversed(range(bits)):
        s = 1 << b
        low, turned = (lambda c, m=s - 1: f"({c} & {m})"), (lambda c, m=s - 1: f"({m} - ({c} & {m}))")
        right, upper = f"((x >> {b}) & 1)", f"((y >> {b}) & 1)"
        x = f"CASE WHEN {upper} = 1 THEN {low('x')} WHEN {right} = 1 THEN {turned('y')} ELSE {low('y')} END"
        y = f"CASE WHEN {upper} = 1 THEN {low('y')} WHEN {right} = 1 THEN {turned('x')} ELSE {low('x')} END"
        q = f"SELECT old_id, depth, prefix, lo0, hi0, lo1, hi1, n, {x} AS x, {y} AS y, h + {s * s} * xor(3 * {right}, {upper}) AS h FROM ({q})"
    return f"SELECT old_id, depth, prefix, lo0, hi0, lo1, hi1, n, min(h) AS h FROM ({q}) GROUP BY ALL"


def balance(counts: str, scheme: str, threshold: int = 1 << 62) -> str:
    """All measures of balance of ``counts`` (n), as one row."""
    ratio = lambda a: f"CASE WHEN avg(n) > 0 THEN round({a} / avg(n), 6) END"
    return f"""SELECT '{scheme}' AS scheme, count(*) AS leaves, count(*) FILTER (WHERE n = 0) AS empty, count(*) FILTER (WHERE n > {threshold}) AS overfull, min(n) AS min_n, max(n) AS max_n, round(avg(n), 6) AS mean_n, round(stddev_pop(n), 6) AS sd, {ratio('stddev_pop(n)')} AS cv,
CAST(quantile_disc(n, 0.5) AS BIGINT) AS p50, CAST(quantile_disc(n, 0.95) AS BIGINT) AS p95, {ratio('max(n)')} AS imbalance, CASE WHEN sum(n) > 0 THEN round((2 * sum(i * n) - (count(*) + 1) * sum(n)) / CAST(count(*) * sum(n) AS DOUBLE), 6) END AS gini FROM (SELECT n, row_number() OVER (ORDER BY n) AS i FROM {counts})"""


def met(name: str = "s", p: str = "", own: str = "own", q: str = "qb") -> str:
    """Pairs of a query and a region it meets, with the region's rows and peer."""
    return f"{name} AS MATERIALIZED (SELECT query_id, {p}leaf.region_id, {p}leaf.n, peer FROM {q} JOIN {p}leaf ON {OVERLAP} JOIN {own} ON {own}.region_id = {p}leaf.region_id)"


def work(s: str, latency: int = 5, alpha: int = 50) -> str:
    """(peer, w): the modelled work of each peer."""
    return f"(SELECT peer, CAST(sum(n) + {alpha} * count(DISTINCT query_id) + {latency} * count(*) AS BIGINT) AS w FROM {s} GROUP BY peer)"


def server(total: str, q: str = "qb", latency: int = 5, alpha: int = 50) -> str:
    """Work of one server that scans ``total`` rows for each query."""
    return f"((SELECT count(*) FROM {q}) * ({total} + {alpha} + {latency}))"
