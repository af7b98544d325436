"""DuckDB SQL of the fields and of the index relations: the oracle side of the catalog."""

from __future__ import annotations

from ..operators.blocks import GridSpec
from ..sources.datasets import EVENT_CUBE, SHIP_CUBE

DAYS = "date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))"


def cents(c: str) -> str:
    return f"CAST(ROUND({c} * 100) AS BIGINT)"


def _by_order(v: str) -> str:
    return f"SELECT l_orderkey AS mc_id, CAST(min({v}) AS BIGINT) AS vmin, CAST(max({v}) AS BIGINT) AS vmax FROM lineitem GROUP BY l_orderkey"


def _running(source: str, by: str = "") -> str:
    p = f"{by}, " if by else ""
    one = f"SELECT {p}x, y, z, sum(c) OVER (PARTITION BY {p}y, z ORDER BY x) AS c FROM {source}"
    two = f"SELECT {p}x, y, z, sum(c) OVER (PARTITION BY {p}x, z ORDER BY y) AS c FROM ({one})"
    return f"SELECT {p}x, y, z, CAST(sum(c) OVER (PARTITION BY {p}x, y ORDER BY z) AS BIGINT) AS c FROM ({two})"


SHIP_HITS = f"SELECT CAST({DAYS} // 40 AS INTEGER) AS x, CAST(l_partkey % 33 AS INTEGER) AS y, CAST(l_suppkey % 33 AS INTEGER) AS z, count(*) AS c FROM lineitem GROUP BY ALL"
_SHIP_FULL = f"(SELECT CAST(a AS INTEGER) AS x, CAST(b AS INTEGER) AS y, CAST(d AS INTEGER) AS z, coalesce(c, 0) AS c FROM range(65) r(a), range(33) s(b), range(33) t(d) LEFT JOIN ({SHIP_HITS}) h ON h.x = a AND h.y = b AND h.z = d)"
SHIP_CUBE_SQL = f"SELECT x, y, z, CAST((255 * c) // (SELECT sum(c) FROM ({SHIP_HITS})) AS BIGINT) AS v FROM ({_running(_SHIP_FULL)})"

_DEPTH_HITS = f"SELECT CAST(least(64, greatest(0, {DAYS} // 40)) AS INTEGER) AS x, CAST((l_partkey % 33 + 33) % 33 AS INTEGER) AS y, CAST((l_suppkey % 33 + 33) % 33 AS INTEGER) AS z, count(*) AS c FROM lineitem WHERE l_shipdate IS NOT NULL AND l_partkey IS NOT NULL AND l_suppkey IS NOT NULL GROUP BY ALL"


def _both_sides(source: str) -> str:
    """low, high: lines below and lines at or above a corner on all axes."""
    for axis, others in (("x", "y, z"), ("y", "x, z"), ("z", "x, y")):
        w = f"OVER (PARTITION BY {others} ORDER BY {axis} ROWS BETWEEN"
        source = f"(SELECT x, y, z, CAST(coalesce(sum(low) {w} UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS low, CAST(sum(high) {w} CURRENT ROW AND UNBOUNDED FOLLOWING) AS BIGINT) AS high FROM {source})"
    return source


_DEPTH_FULL = f"(SELECT CAST(a AS INTEGER) AS x, CAST(b AS INTEGER) AS y, CAST(d AS INTEGER) AS z, coalesce(c, 0) AS low, coalesce(c, 0) AS high FROM range(66) r(a), range(34) s(b), range(34) t(d) LEFT JOIN ({_DEPTH_HITS}) h ON h.x = a AND h.y = b AND h.z = d)"
SHIP_DEPTH_SQL = f"SELECT x, y, z, 64 * (low / n) * (high / n) AS v FROM {_both_sides(_DEPTH_FULL)}, (SELECT CAST(sum(c) AS BIGINT) AS n FROM ({_DEPTH_HITS}))"

_EVENT_Z = "SELECT event_type, CAST(row_number() OVER (ORDER BY event_type) - 1 AS INTEGER) AS z FROM (SELECT DISTINCT event_type FROM events)"
EVENT_HITS = f"SELECT CAST(day(ts) - 1 AS INTEGER) AS step, CAST(hour(ts) + 1 AS INTEGER) AS x, CAST(user_id % 16 + 1 AS INTEGER) AS y, z, count(*) AS c FROM events JOIN ({_EVENT_Z}) USING (event_type) GROUP BY ALL"
EVENT_FULL = f"SELECT CAST(s AS INTEGER) AS step, CAST(a AS INTEGER) AS x, CAST(b AS INTEGER) AS y, CAST(d AS INTEGER) AS z, coalesce(c, 0) AS c FROM range(30) q(s), range(25) r(a), range(17) u(b), range(5) t(d) LEFT JOIN ({EVENT_HITS}) h ON h.step = s AND h.x = a AND h.y = b AND h.z = d"
EVENT_CUBE_SQL = f"SELECT step, x, y, z, c AS v FROM ({_running(f'({EVENT_FULL})', 'step')})"


def blocks_sql(volume: str, spec: GridSpec, by: str = "") -> str:
    """by, mc_id, vmin, vmax, vertices of a volume's blocks with shared faces."""
    s, (nx, ny, nz) = spec.side, spec.blocks()
    p = f"{by}, " if by else ""
    own = lambda a, n: f"unnest(list_filter([{a} // {s}, CASE WHEN {a} % {s} = 0 THEN {a} // {s} - 1 END], lambda b: b >= 0 AND b < {n}))"
    one = f"SELECT {p}{own('x', nx)} AS bx, y, z, v FROM ({volume})"
    two = f"SELECT {p}bx, {own('y', ny)} AS by_, z, v FROM ({one})"
    three = f"SELECT {p}bx, by_, {own('z', nz)} AS bz, v FROM ({two})"
    return f"SELECT {p}CAST(bx + {nx} * (by_ + {ny} * bz) AS BIGINT) AS mc_id, min(v) AS vmin, max(v) AS vmax, count(*) AS vertices FROM ({three}) GROUP BY {p}mc_id"


TEXT_SQL = "SELECT CAST(doc_id AS INTEGER) AS step, i, CAST(unicode(text[i + 1]) AS BIGINT) AS v FROM (SELECT doc_id, text, unnest(range(length(text))) AS i FROM documents)"

IV = {
    "order_qty": _by_order("CAST(l_quantity AS INTEGER)"),
    "order_date": _by_order(DAYS),
    "order_price": _by_order(cents("l_extendedprice")),
    "vec_block": "SELECT vec_id AS mc_id, CAST(list_min(embedding) AS DOUBLE) AS vmin, CAST(list_max(embedding) AS DOUBLE) AS vmax FROM embeddings",
    "event_user_day": f"SELECT CAST(day(ts) - 1 AS INTEGER) AS step, user_id AS mc_id, min({cents('value')}) AS vmin, max({cents('value')}) AS vmax FROM events GROUP BY 1, 2",
    "ship_cube": f"SELECT mc_id, vmin, vmax FROM ({blocks_sql(SHIP_CUBE_SQL, SHIP_CUBE)})",
    "event_cube": f"SELECT step, mc_id, vmin, vmax FROM ({blocks_sql(EVENT_CUBE_SQL, EVENT_CUBE, 'step')})",
    "text_bytes": f"SELECT step, (i % 16) // 4 + 4 * (((i // 16) % 16) // 4) + 16 * ((i // 256) // 4) AS mc_id, min(v) AS vmin, max(v) AS vmax FROM ({TEXT_SQL}) GROUP BY 1, 2",
    "doc_len": "SELECT lang || '/' || source AS mc_id, lang, source, min(n_chars) AS vmin, max(n_chars) AS vmax FROM documents GROUP BY lang, source",
    "conv_len": "SELECT conv_id AS mc_id, CAST(min(length(coalesce(text, ''))) AS BIGINT) AS vmin, CAST(max(length(coalesce(text, ''))) AS BIGINT) AS vmax FROM conversations GROUP BY conv_id",
    "nation_bal": f"SELECT c_nationkey || '/' || c_mktsegment AS mc_id, c_nationkey, c_mktsegment, min({cents('c_acctbal')}) AS vmin, max({cents('c_acctbal')}) AS vmax FROM customer GROUP BY c_nationkey, c_mktsegment",
}


def iv(name: str) -> str:
    """Kept intervals as a CTE."""
    return f"iv AS (SELECT * FROM ({IV[name]}) WHERE vmin < vmax)"


def index(name: str, by: str = "", source: str | None = None) -> str:
    """CTEs iv, e (v, rank), p (lo, hi, level, node, pos) and b (bricks)."""
    k = f"{by}, " if by else ""
    part = f"PARTITION BY {by} " if by else ""
    on = f"iv.{by} = {{0}}.{by} AND " if by else ""
    return f"""{source or iv(name)},
e AS (SELECT {k}v, row_number() OVER ({part}ORDER BY v) AS rank FROM (SELECT DISTINCT {k}unnest([vmin, vmax]) AS v FROM iv)),
a AS (SELECT iv.*, l.rank AS lo, h.rank AS hi, CAST(length(bin(xor(l.rank - 1, h.rank))) - 1 AS INTEGER) AS level FROM iv JOIN e l ON {on.format('l')}iv.vmin = l.v JOIN e h ON {on.format('h')}iv.vmax = h.v),
n AS (SELECT *, (hi >> level) << level AS node FROM a),
p AS (SELECT *, row_number() OVER ({part}ORDER BY level DESC, node, vmax DESC, vmin, mc_id) - 1 AS pos FROM n),
b AS (SELECT {k}node, max(level) AS level, vmax, min(vmin) AS min_vmin, min(pos) AS start_pos, count(*) AS n_mc FROM p GROUP BY {k}node, vmax)"""


def lams(values) -> str:
    """CTE l (lam)."""
    return "l(lam) AS (VALUES " + ", ".join(f"({v})" for v in values) + ")"


def stripe(p: int, source: str = "iv") -> str:
    """Columns of iv with set_id, pos, disk."""
    n = f"(SELECT count(*) FROM {source})"
    k = f"greatest(1, CAST(floor(sqrt({n} // {p})) AS BIGINT))"
    size = f"CAST(ceil({n} / {k}) AS BIGINT)"
    first = f"SELECT *, (row_number() OVER (ORDER BY vmax DESC, vmin, mc_id) - 1) // {size} AS set_id FROM {source}"
    return f"SELECT *, CAST(pos % {p} AS INTEGER) AS disk FROM (SELECT *, set_id * {size} + row_number() OVER (PARTITION BY set_id ORDER BY vmin, vmax DESC, mc_id) - 1 AS pos FROM ({first}))"


def balance(striped: str, p: int) -> str:
    """lam, active, avg, max_diff over a CTE l and a relation with disk."""
    return f"""SELECT lam, CAST(coalesce(sum(n), 0) AS BIGINT) AS active, round(coalesce(sum(n), 0) / {p}, 4) AS avg, CAST(coalesce(max(n), 0) - CASE WHEN count(n) < {p} THEN 0 ELSE min(n) END AS BIGINT) AS max_diff
FROM l LEFT JOIN (SELECT lam, disk, count(*) AS n FROM ({striped}) JOIN l ON vmin <= lam AND lam <= vmax GROUP BY lam, disk) USING (lam) GROUP BY lam"""


def cells(volume: str, by: str = "") -> str:
    """by, x, y, z, v0..v7 of all cells, by three lead windows."""
    k = f"{by}, " if by else ""
    w = lambda part, axis: f"OVER (PARTITION BY {k}{part} ORDER BY {axis})"
    a = f"SELECT {k}x, y, z, v AS v0, lead(v) {w('y, z', 'x')} AS v1 FROM ({volume})"
    b = f"SELECT *, lead(v0) {w('x, z', 'y')} AS v2, lead(v1) {w('x, z', 'y')} AS v3 FROM ({a})"
    c = "SELECT *, " + ", ".join(f"lead(v{i}) {w('x, y', 'z')} AS v{i + 4}" for i in range(4)) + f" FROM ({b})"
    return f"SELECT * FROM ({c}) WHERE v7 IS NOT NULL AND v6 IS NOT NULL AND v5 IS NOT NULL AND v3 IS NOT NULL"


CASE = "CAST(" + " + ".join(f"(CASE WHEN v{i} >= lam THEN {1 << i} ELSE 0 END)" for i in range(8)) + " AS INTEGER)"
