"""Pieces of SQL that the oracles are made of; DuckDB runs them on the given tables."""

from __future__ import annotations

from trajengine.carriers import DAY, EPOCH_2024, PORT_PRIME, PORT_RADIUS, STREET_HALF, WEEK


def _walk(skew: bool) -> str:
    home = (lambda d: f"10*({d})*({d})*({d})") if skew else (lambda d: f"1000*({d})")
    u, tens = "user_id % 10", "(user_id // 10) % 10"
    return f"""ev AS (SELECT CAST(user_id AS BIGINT) AS user_id, epoch_us(ts) AS t, CAST(json_extract_string(props, '$.k') AS BIGINT) - 49 AS dx,
        CAST(round(value * 100) AS BIGINT) % 101 - 50 AS dy FROM events),
    walk AS (SELECT user_id, t, CAST({home(u)} + sum(dx) OVER w AS DOUBLE) AS x, CAST({home(tens)} + sum(dy) OVER w AS DOUBLE) AS y
        FROM ev WINDOW w AS (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING))"""


def _events(trip: str, skew: bool = False) -> str:
    return f"{_walk(skew)},\n    pts AS (SELECT CAST({trip} AS BIGINT) AS trip_id, t, x, y FROM walk)"


POINTS = {
    "ev_trip": _events("user_id"),
    "ev_week": _events(f"user_id * 8 + (t - {EPOCH_2024}) // {WEEK}"),
    "ev_day": _events(f"user_id * 64 + (t - {EPOCH_2024}) // {DAY}"),
    "ev_skew": _events(f"user_id * 8 + (t - {EPOCH_2024}) // {WEEK}", skew=True),
    "li_trip": """li AS (SELECT CAST(l_suppkey AS BIGINT) AS s, year(l_shipdate) AS y, epoch_us(l_shipdate) AS t, sum(CAST(round(l_quantity) AS BIGINT) - 25) AS dx,
        sum(CAST(round(l_extendedprice * 100) AS BIGINT) % 101 - 50) AS dy FROM lineitem GROUP BY ALL),
    pts AS (SELECT s * 10000 + y AS trip_id, t, CAST(1000 * (s % 10) + sum(dx) OVER w AS DOUBLE) AS x, CAST(1000 * ((s // 10) % 10) + sum(dy) OVER w AS DOUBLE) AS y
        FROM li WINDOW w AS (PARTITION BY s ORDER BY t ROWS UNBOUNDED PRECEDING))""",
    "ord_trip": """od AS (SELECT CAST(o_custkey AS BIGINT) AS c, epoch_us(o_orderdate) AS t, sum(CAST(round(o_totalprice * 100) AS BIGINT) % 101 - 50) AS dx, sum(o_orderkey % 99 - 49) AS dy FROM orders GROUP BY ALL),
    pts AS (SELECT c AS trip_id, t, CAST((c_nationkey % 5) * 2000 + sum(dx) OVER w AS DOUBLE) AS x, CAST((c_nationkey // 5) * 2000 + sum(dy) OVER w AS DOUBLE) AS y
        FROM od JOIN customer ON c = c_custkey WINDOW w AS (PARTITION BY c ORDER BY t ROWS UNBOUNDED PRECEDING))""",
    "em_trip": """pts AS (SELECT CAST(label AS BIGINT) AS trip_id, CAST(vec_id * 1000000 AS BIGINT) AS t, round(CAST(embedding[1] AS DOUBLE) * 1000) AS x,
        round(CAST(embedding[2] AS DOUBLE) * 1000) AS y, round(CAST(embedding[3] AS DOUBLE) * 1000) AS z FROM embeddings)""",
}
UNITS = """u AS (SELECT trip_id, CAST(seq AS INTEGER) AS seq, t0, x0, y0, coalesce(t1, t0) AS t1, coalesce(x1, x0) AS x1, coalesce(y1, y0) AS y1, t1 IS NULL AS degenerate
        FROM (SELECT trip_id, row_number() OVER w AS seq, t AS t0, x AS x0, y AS y0, lead(t) OVER w AS t1, lead(x) OVER w AS x1, lead(y) OVER w AS y1
              FROM pts WINDOW w AS (PARTITION BY trip_id ORDER BY t)) WHERE t1 IS NOT NULL OR seq = 1)"""
BOXES = """tb AS (SELECT trip_id, min(x) AS b_xmin, max(x) AS b_xmax, min(y) AS b_ymin, max(y) AS b_ymax, min(t) AS b_tmin, max(t) AS b_tmax, count(*) AS n_points FROM pts GROUP BY trip_id)"""
LENGTH = "sqrt((x1 - x0) * (x1 - x0) + (y1 - y0) * (y1 - y0))"


def query(carrier: str, *ctes: str, select: str) -> str:
    return "WITH " + ",\n    ".join((POINTS[carrier], *ctes)) + "\n" + select


def slab(box: dict) -> tuple[str, str]:
    low, high = ["0.0::DOUBLE"], ["1.0::DOUBLE"]
    for a, (lo, hi) in box.items():
        d = f"({a}1 - {a}0)"
        low.append(f"CASE WHEN {d} > 0 THEN CAST({lo} - {a}0 AS DOUBLE) / CAST({d} AS DOUBLE) WHEN {d} < 0 THEN CAST({hi} - {a}0 AS DOUBLE) / CAST({d} AS DOUBLE) WHEN {a}0 BETWEEN {lo} AND {hi} THEN 0.0 ELSE 2.0 END")
        high.append(f"CASE WHEN {d} > 0 THEN CAST({hi} - {a}0 AS DOUBLE) / CAST({d} AS DOUBLE) WHEN {d} < 0 THEN CAST({lo} - {a}0 AS DOUBLE) / CAST({d} AS DOUBLE) WHEN {a}0 BETWEEN {lo} AND {hi} THEN 1.0 ELSE -1.0 END")
    return f"greatest({', '.join(low)})", f"least({', '.join(high)})"


def in_box(box: dict) -> str:
    a, b = slab(box)
    return f"{a} <= {b}"


#: Corners of a street by shape, as offsets of its half-size.
_SHAPES = [(0, [(-1, -1), (1, -1), (1, 1), (-1, 1)]), (1, [(0, -1), (1, 0), (0, 1), (-1, 0)]), (2, [(-1, -1), (1, -1), (1, 0), (0, 0), (0, 1), (-1, 1)])]


def _edges(source: str, shape: str) -> str:
    rows = ", ".join(f"({s}, {p[0]}, {p[1]}, {q[0]}, {q[1]})" for s, ring in _SHAPES for p, q in zip(ring, ring[1:] + ring[:1], strict=True))
    return f"""eg AS (SELECT c.id, CAST(c.cx + c.h * px AS DOUBLE) AS ax, CAST(c.cy + c.h * py AS DOUBLE) AS ay, CAST(c.cx + c.h * qx AS DOUBLE) AS bx, CAST(c.cy + c.h * qy AS DOUBLE) AS by_
        FROM ({source}) c JOIN (VALUES {rows}) v(shape, px, py, qx, qy) ON v.shape = {shape})"""


STREETS = _edges(f"SELECT CAST(n_nationkey AS INTEGER) AS id, (n_nationkey % 5) * 2000 + 1000 AS cx, (n_nationkey // 5) * 2000 + 1000 AS cy, {STREET_HALF} AS h FROM nation", "c.id % 3")


def ports(n: int, source: str = "part") -> str:
    key = {"part": "p_partkey", "supplier": "s_suppkey"}[source]
    return _edges(f"SELECT CAST({key} AS BIGINT) AS id, ({key} * 3701) % {PORT_PRIME} AS cx, ({key} * 6113) % {PORT_PRIME} AS cy, {PORT_RADIUS} AS h FROM {source} WHERE {key} < {n}", "1")


def polygon(corners: list[tuple[float, float]]) -> str:
    rows = ", ".join(f"(0, {p[0]}::DOUBLE, {p[1]}::DOUBLE, {q[0]}::DOUBLE, {q[1]}::DOUBLE)" for p, q in zip(corners, corners[1:] + corners[:1], strict=True))
    return f"eg AS (SELECT * FROM (VALUES {rows}) v(id, ax, ay, bx, by_))"


def _side(ax: str, ay: str, bx: str, by: str, px: str, py: str) -> str:
    return f"(({bx} - {ax}) * ({py} - {ay}) - ({by} - {ay}) * ({px} - {ax}))"


def met(units: str = "u", extra: str = "") -> str:
    """met(id, trip_id): regions of eg that a unit meets."""
    a, b = _side("x0", "y0", "x1", "y1", "ax", "ay"), _side("x0", "y0", "x1", "y1", "bx", "by_")
    c, d = _side("ax", "ay", "bx", "by_", "x0", "y0"), _side("ax", "ay", "bx", "by_", "x1", "y1")
    cross = f"(sign({a}) * sign({b}) <= 0 AND sign({c}) * sign({d}) <= 0 AND NOT ({a} = 0 AND {b} = 0 AND {c} = 0 AND {d} = 0))"
    parity = lambda e: f"(sum(CASE WHEN (ay > y{e}) <> (by_ > y{e}) AND CASE WHEN by_ > ay THEN {_side('ax', 'ay', 'bx', 'by_', f'x{e}', f'y{e}')} > 0 ELSE {_side('ax', 'ay', 'bx', 'by_', f'x{e}', f'y{e}')} < 0 END THEN 1 ELSE 0 END) % 2 = 1)"
    on = lambda e: f"bool_or({_side('ax', 'ay', 'bx', 'by_', f'x{e}', f'y{e}')} = 0 AND x{e} BETWEEN least(ax, bx) AND greatest(ax, bx) AND y{e} BETWEEN least(ay, by_) AND greatest(ay, by_))"
    box = "gb AS (SELECT id, min(least(ax, bx)) AS xmin, max(greatest(ax, bx)) AS xmax, min(least(ay, by_)) AS ymin, max(greatest(ay, by_)) AS ymax FROM eg GROUP BY id)"
    return f"""{box},
    met AS (SELECT DISTINCT id, trip_id FROM (SELECT e.id, trip_id, seq, x0, y0, x1, y1, t0{extra} FROM {units} JOIN gb ON greatest(x0, x1) >= xmin AND least(x0, x1) <= xmax AND greatest(y0, y1) >= ymin AND least(y0, y1) <= ymax
        JOIN eg e ON e.id = gb.id GROUP BY ALL HAVING bool_or({cross}) OR {parity(0)} OR {parity(1)} OR {on(0)} OR {on(1)}))"""


def distance(queries: str) -> str:
    """st: stretches of shared time with each query trip q(trip_id, ...); td: the distance as stretches of a temporal float."""
    at = lambda s, a, t: f"({s}.{a}0 + ({s}.{a}1 - {s}.{a}0) * ((CAST({t} AS DOUBLE) - {s}.t0) / CAST({s}.t1 - {s}.t0 AS DOUBLE)))"
    lo, hi = "greatest(a.t0, b.t0)", "least(a.t1, b.t1)"
    return f"""q AS ({queries}),
    st AS (SELECT b.trip_id AS query_id, a.trip_id, CAST({lo} AS DOUBLE) AS lo, CAST({hi} AS DOUBLE) AS hi, {at('a', 'x', lo)} - {at('b', 'x', lo)} AS px, {at('a', 'y', lo)} - {at('b', 'y', lo)} AS py,
        {at('a', 'x', hi)} - {at('b', 'x', hi)} AS ex, {at('a', 'y', hi)} - {at('b', 'y', hi)} AS ey
        FROM u a JOIN u b ON a.t0 < b.t1 AND b.t0 < a.t1 WHERE b.trip_id IN (SELECT trip_id FROM q) AND a.trip_id <> b.trip_id AND a.t1 > a.t0 AND b.t1 > b.t0),
    s2 AS (SELECT *, ex - px AS dx, ey - py AS dy FROM st),
    s3 AS (SELECT *, CASE WHEN dx * dx + dy * dy > 0 THEN -(px * dx + py * dy) / (dx * dx + dy * dy) END AS s FROM s2),
    s4 AS (SELECT query_id, trip_id, lo, hi, px, py, dx, dy, 0.0::DOUBLE AS a, CASE WHEN s > 0 AND s < 1 THEN s ELSE 1.0 END AS b FROM s3
        UNION ALL SELECT query_id, trip_id, lo, hi, px, py, dx, dy, s, 1.0 FROM s3 WHERE s > 0 AND s < 1),
    td AS (SELECT query_id, trip_id, lo + a * (hi - lo) AS t0, lo + b * (hi - lo) AS t1, sqrt((px + a * dx) * (px + a * dx) + (py + a * dy) * (py + a * dy)) AS v0,
        sqrt((px + b * dx) * (px + b * dx) + (py + b * dy) * (py + b * dy)) AS v1 FROM s4),
    md AS (SELECT query_id, trip_id, sum((v0 + v1) / 2 * (t1 - t0)) / sum(t1 - t0) AS dist FROM td GROUP BY query_id, trip_id)"""


def cell(axis: str, lo: float, hi: float, level: int) -> str:
    side = 1 << level
    return f"CAST(least({side - 1}, greatest(0, floor(({axis} - {lo}) / ({hi} - {lo}) * {side}))) AS BIGINT)"


def zcode(level: int, *cells: str) -> str:
    d = len(cells)
    return " + ".join(f"((({c}) >> {b}) & 1) * {1 << d * b + i}" for b in range(level) for i, c in enumerate(cells))
