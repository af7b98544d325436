"""DuckDB SQL of cell cases, meshes and frames, derived there from the cube alone: no table of the engine goes in."""

from __future__ import annotations

from ..operators.blocks import GridSpec
from .fields import CASE, cells

#: edges (e, a, b); corners of faces in turn (f, k, c); crossings of each case and face; follow (case_no, e, nxt); tris (case_no, tri, e0, e1, e2).
CASES = """edges AS (SELECT row_number() OVER (ORDER BY axis, a) - 1 AS e, a, a | (1 << axis) AS b FROM range(3) p(axis), range(8) q(a) WHERE (a >> axis) & 1 = 0),
faces AS (SELECT 2 * axis + top AS f, CASE WHEN top = 1 THEN k ELSE 3 - k END AS k, (top << axis) | (ru << ((axis + 1) % 3)) | (rw << ((axis + 2) % 3)) AS c
  FROM range(3) p(axis), range(2) q(top), (VALUES (0, 0, 0), (1, 1, 0), (2, 1, 1), (3, 0, 1)) r(k, ru, rw)),
sides AS (SELECT x.f, x.k, y.c AS into_c, x.c AS from_c, e FROM faces x JOIN faces y ON y.f = x.f AND y.k = (x.k + 1) % 4 JOIN edges ON a = least(x.c, y.c) AND b = greatest(x.c, y.c)),
crossed AS (SELECT case_no, f, e, (case_no >> into_c) & 1 AS enters, row_number() OVER (PARTITION BY case_no, f ORDER BY k) - 1 AS i, count(*) OVER (PARTITION BY case_no, f) AS n
  FROM range(256) g(case_no), sides WHERE (case_no >> into_c) & 1 <> (case_no >> from_c) & 1),
follow AS (SELECT x.case_no, x.e, y.e AS nxt FROM crossed x JOIN crossed y ON y.case_no = x.case_no AND y.f = x.f AND y.i = (x.i + 1) % x.n WHERE x.enters = 1),
walk AS (SELECT case_no, e AS start, e AS cur, 0 AS s FROM follow UNION ALL SELECT w.case_no, w.start, f.nxt, w.s + 1 FROM walk w JOIN follow f ON f.case_no = w.case_no AND f.e = w.cur WHERE f.nxt <> w.start),
loops AS (SELECT * FROM (SELECT *, min(cur) OVER (PARTITION BY case_no, start) AS least_e FROM walk) WHERE start = least_e),
tris AS (SELECT x.case_no, row_number() OVER (PARTITION BY x.case_no ORDER BY x.start, x.s) - 1 AS tri, x.start AS e0, x.cur AS e1, y.cur AS e2 FROM loops x JOIN loops y ON y.case_no = x.case_no AND y.start = x.start AND y.s = x.s + 1 WHERE x.s > 0)"""

#: A list of 256 counts, by another way: on the cube's surface the loops part inside from outside pieces, so there is one loop less than pieces; a fan has two triangles less than edges.
SIZES = """(WITH RECURSIVE bits AS (SELECT case_no, c, (case_no >> c) & 1 AS inside FROM range(256) g(case_no), range(8) p(c)),
near AS (SELECT x.case_no, x.c AS a, y.c AS b FROM bits x JOIN bits y ON y.case_no = x.case_no AND y.inside = x.inside WHERE bit_count(xor(x.c, y.c)) = 1
  OR (x.inside = 0 AND bit_count(xor(x.c, y.c)) = 2 AND (x.case_no >> xor(x.c, xor(x.c, y.c) & -xor(x.c, y.c))) & 1 = 1 AND (x.case_no >> xor(y.c, xor(x.c, y.c) & -xor(x.c, y.c))) & 1 = 1)),
reach AS (SELECT case_no, c AS a, c AS b FROM bits UNION SELECT r.case_no, r.a, n.b FROM reach r JOIN near n ON n.case_no = r.case_no AND n.a = r.b),
pieces AS (SELECT case_no, count(*) AS n FROM (SELECT case_no, a FROM reach GROUP BY case_no, a HAVING min(b) = a) GROUP BY case_no),
cuts AS (SELECT x.case_no, count(*) AS n FROM bits x JOIN bits y ON y.case_no = x.case_no AND y.c > x.c AND y.inside <> x.inside WHERE bit_count(xor(x.c, y.c)) = 1 GROUP BY x.case_no)
SELECT list(CAST(coalesce(cuts.n - 2 * (pieces.n - 1), 0) AS BIGINT) ORDER BY case_no) FROM pieces LEFT JOIN cuts USING (case_no))"""


def mesh(volume: str, spec: GridSpec, lam: str) -> str:
    """CTEs up to m (mc_id, cell, tri, a0..b2 vertex ids, x0..z2): WITH RECURSIVE has to stand in front."""
    s, (nbx, nby, _) = spec.side, spec.blocks()
    points = []
    for k in range(3):
        a, b = (f"ed{k}.{c}" for c in "ab")
        points.append(f"x + ({a} & 1) + {spec.nx} * (y + (({a} >> 1) & 1) + {spec.ny} * CAST(z + ({a} >> 2) AS BIGINT)) AS a{k}, x + ({b} & 1) + {spec.nx} * (y + (({b} >> 1) & 1) + {spec.ny} * CAST(z + ({b} >> 2) AS BIGINT)) AS b{k}")
        t = f"(({lam} - CAST(vs[{a} + 1] AS DOUBLE)) / (CAST(vs[{b} + 1] AS DOUBLE) - CAST(vs[{a} + 1] AS DOUBLE)))"
        for i, axis in enumerate("xyz"):
            p, q = (f"CAST({axis} + (({c} >> {i}) & 1) AS DOUBLE)" for c in (a, b))
            points.append(f"{p} + {t} * ({q} - {p}) AS {axis}{k}")
    joins = " ".join(f"JOIN edges ed{k} ON ed{k}.e = tris.e{k}" for k in range(3))
    return f"""{CASES},
grid AS ({cells(volume)}),
cased AS (SELECT x, y, z, [v0, v1, v2, v3, v4, v5, v6, v7] AS vs, {CASE} AS case_no FROM grid, (SELECT {lam} AS lam)),
local AS (SELECT *, x // {s} AS bx, y // {s} AS by_, z // {s} AS bz FROM cased WHERE case_no NOT IN (0, 255)),
m AS (SELECT CAST(bx + {nbx} * (by_ + {nby} * bz) AS BIGINT) AS mc_id, CAST(x - bx * {s} + least({s}, {spec.nx - 1} - bx * {s}) * (y - by_ * {s} + least({s}, {spec.ny - 1} - by_ * {s}) * (z - bz * {s})) AS INTEGER) AS cell, CAST(tri AS INTEGER) AS tri, {", ".join(points)}
  FROM local JOIN tris USING (case_no) {joins})"""


def frame(cam, keys: str, extra: str = "", join: str = "") -> str:
    """keys, depth, shade, mc_id, cell, tri of the front-most fragment; extra: more columns of fragments, join: more relations beside m."""
    sx, sy = cam.w / (cam.x1 - cam.x0), cam.h / (cam.y1 - cam.y0)
    uv = ", ".join(f"(x{k} - {cam.x0}::DOUBLE) * {sx}::DOUBLE - 0.5::DOUBLE AS u{k}, (y{k} - {cam.y0}::DOUBLE) * {sy}::DOUBLE - 0.5::DOUBLE AS v{k}" for k in range(3))
    side = lambda a, b: f"(u{b} - u{a}) * (py - v{a}) - (v{b} - v{a}) * (px - u{a})"
    low, high = (lambda c: f"least({c}0, {c}1, {c}2)"), (lambda c: f"greatest({c}0, {c}1, {c}2)")
    return f"""n AS (SELECT *, (y1 - y0) * (z2 - z0) - (z1 - z0) * (y2 - y0) AS nx, (z1 - z0) * (x2 - x0) - (x1 - x0) * (z2 - z0) AS ny, (x1 - x0) * (y2 - y0) - (y1 - y0) * (x2 - x0) AS nz, {uv} FROM m {join}),
o AS (SELECT *, sqrt(nx * nx + ny * ny + nz * nz) AS size FROM n),
q AS (SELECT *, CAST(CASE WHEN size > 0 THEN round(255 * (abs(nz) / size)) ELSE 0 END AS INTEGER) AS shade, unnest(range(greatest(0, CAST(ceil({low('u')}) AS BIGINT)), least({cam.w - 1}, CAST(floor({high('u')}) AS BIGINT)) + 1)) AS px FROM o),
r AS (SELECT *, unnest(range(greatest(0, CAST(ceil({low('v')}) AS BIGINT)), least({cam.h - 1}, CAST(floor({high('v')}) AS BIGINT)) + 1)) AS py FROM q),
w AS (SELECT *, {side(1, 2)} AS w0, {side(2, 0)} AS w1, {side(0, 1)} AS w2 FROM r),
f AS (SELECT *{extra}, round((w0 * z0 + w1 * z1 + w2 * z2) / (w0 + w1 + w2), 9) AS depth FROM w WHERE w0 + w1 + w2 <> 0 AND ((w0 >= 0 AND w1 >= 0 AND w2 >= 0) OR (w0 <= 0 AND w1 <= 0 AND w2 <= 0)))
SELECT {", ".join(f"CAST({k} AS INTEGER) AS {k}" for k in keys.split(", "))}, depth, shade, mc_id, cell, tri FROM (SELECT *, row_number() OVER (PARTITION BY {keys} ORDER BY depth, shade, mc_id, cell, tri) AS place FROM f) WHERE place = 1"""


def measures(volume: str, spec: GridSpec, lam: str) -> str:
    """triangles, points, edges, open_edges, euler, area, volume of a mesh."""
    ends = "(" + " UNION ALL ".join(f"SELECT [a{i}, b{i}] AS p, [a{j}, b{j}] AS q FROM m" for i, j in ((0, 1), (1, 2), (2, 0))) + ")"
    return f"""WITH RECURSIVE {mesh(volume, spec, lam)},
n AS (SELECT *, (y1 - y0) * (z2 - z0) - (z1 - z0) * (y2 - y0) AS nx, (z1 - z0) * (x2 - x0) - (x1 - x0) * (z2 - z0) AS ny, (x1 - x0) * (y2 - y0) - (y1 - y0) * (x2 - x0) AS nz FROM m),
t AS (SELECT count(*) AS triangles, round(sum(sqrt(nx * nx + ny * ny + nz * nz) / 2), 6) AS area, round(sum((x0 * nx + y0 * ny + z0 * nz) / 6), 6) AS volume FROM n),
p AS (SELECT count(*) AS points FROM (SELECT DISTINCT p FROM {ends})),
e AS (SELECT count(*) AS edges, count(*) FILTER (uses <> 2) AS open_edges FROM (SELECT least(p, q) AS lo, greatest(p, q) AS hi, count(*) AS uses FROM {ends} GROUP BY 1, 2))
SELECT triangles, area, volume, points, edges, open_edges, points - edges + triangles AS euler FROM t, p, e"""
