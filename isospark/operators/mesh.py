"""Cells of active metacells, triangles of cells, measures of meshes."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .blocks import GridSpec, finite
from .cases import CORNERS, EDGES, TET_EDGES, case_table, cube_cases, cube_tetrahedra, tet_cases

KEYS = ("step", "disk")


def _keys(df: DataFrame) -> list[str]:
    return [c for c in KEYS if c in df.columns]


def cells_of(mc: DataFrame, spec: GridSpec, keep: tuple[str, ...] = ()) -> DataFrame:
    """keys and the columns in keep, mc_id, cell, x, y, z (lowest corner in the grid), corners array of 8 values."""
    keys = [*_keys(mc), *keep]
    s = spec.side
    cx, cy, cz = F.col("lx") - 1, F.col("ly") - 1, F.col("lz") - 1
    d = mc.select(*keys, "mc_id", "bx", "by", "bz", "lx", "ly", "values", cx.alias("cx"), cy.alias("cy"), F.explode(F.sequence(F.lit(0), cx * cy * cz - 1)).alias("cell"))
    i, j, k = F.col("cell") % F.col("cx"), F.expr("cell div cx") % F.col("cy"), F.expr("cell div (cx * cy)")
    at = lambda a, b, c: F.get("values", ((i + a) + F.col("lx") * ((j + b) + F.col("ly") * (k + c))).cast("int"))
    corners = F.array(*[at(*c) for c in CORNERS])
    pos = [(F.col(f"b{axis}") * s + n).cast("int").alias(axis) for axis, n in zip("xyz", (i, j, k))]
    return d.select(*keys, "mc_id", F.col("cell").cast("int").alias("cell"), *pos, corners.alias("corners"))


def case_of(corners: Column, lam, n: int = 8) -> Column:
    """Sum of 2**i over corners at or above lam (a value or a column); null if a corner is null or NaN."""
    out = F.lit(0)
    for i in range(n):
        out = out + F.when(F.get(corners, i) >= F.lit(lam), 1 << i).otherwise(0)
    return F.when(F.forall(corners, finite), out)


def active_cells(mc: DataFrame, spec: GridSpec, lam) -> DataFrame:
    """Cells with corners on both sides, and their case."""
    d = cells_of(mc, spec).withColumn("case", case_of(F.col("corners"), lam))
    return d.where((F.col("case") > 0) & (F.col("case") < 255))


def triangle_counts(mc: DataFrame, spec: GridSpec) -> DataFrame:
    """lam, active_cells, triangles of blocks that carry the isovalue they are active for: all isovalues in one pass."""
    sizes = F.array(*[F.lit(len(t)) for t in cube_cases()])
    d = cells_of(mc, spec, ("lam",)).withColumn("case", case_of(F.col("corners"), F.col("lam")))
    d = d.where((F.col("case") > 0) & (F.col("case") < 255))
    return d.groupBy("lam").agg(F.count(F.lit(1)).alias("active_cells"), F.sum(F.get(sizes, F.col("case"))).cast("long").alias("triangles"))


def triangle_count(mc: DataFrame, spec: GridSpec, lam) -> DataFrame:
    """One row: active_cells, triangles."""
    sizes = F.array(*[F.lit(len(t)) for t in cube_cases()])
    d = active_cells(mc, spec, lam)
    return d.agg(F.count(F.lit(1)).alias("active_cells"), F.coalesce(F.sum(F.get(sizes, F.col("case"))), F.lit(0)).cast("long").alias("triangles"))


def _point(ca: Column, cb: Column, va: Column, vb: Column, lam) -> Column:
    t = (F.lit(float(lam)) - va.cast("double")) / (vb.cast("double") - va.cast("double"))
    return ca + t * (cb - ca)


def triangulate(mc: DataFrame, spec: GridSpec, lam, engine: str = "columns") -> DataFrame:
    """Mesh: keys, mc_id, cell, tri, e0..e2 struct<a, b> (global vertex ids), x0..z2 in grid units.

    A point always goes from the lower to the higher vertex, so equal points of
    neighbouring cells and blocks are equal to the bit.
    """
    if engine == "arrow":
        return _triangulate_arrow(mc, spec, lam)
    table = F.broadcast(case_table(mc.sparkSession).where("case > 0 and case < 255"))
    d = active_cells(mc, spec, lam).join(table, "case")
    d = d.select(*_keys(mc), "mc_id", "cell", "x", "y", "z", "corners", F.posexplode("tris").alias("tri", "t"))
    first = F.array(*[F.lit(a) for a, _ in EDGES])
    second = F.array(*[F.lit(b) for _, b in EDGES])
    bit = [F.array(*[F.lit(c[axis]) for c in CORNERS]) for axis in range(3)]
    out = []
    for n, e in enumerate("abc"):
        a, b = F.get(first, F.col(f"t.{e}")), F.get(second, F.col(f"t.{e}"))
        vid = lambda c: ((F.col("x") + F.get(bit[0], c)) + spec.nx * ((F.col("y") + F.get(bit[1], c)) + spec.ny * (F.col("z") + F.get(bit[2], c)).cast("long"))).cast("long")
        out.append(F.struct(vid(a).alias("a"), vid(b).alias("b")).alias(f"e{n}"))
        for i, axis in enumerate("xyz"):
            pa_, pb_ = (F.col(axis) + F.get(bit[i], a)).cast("double"), (F.col(axis) + F.get(bit[i], b)).cast("double")
            out.append(_point(pa_, pb_, F.get("corners", a), F.get("corners", b), lam).alias(f"{axis}{n}"))
    return d.select(*_keys(mc), "mc_id", "cell", "tri", *out)


def _triangulate_arrow(mc: DataFrame, spec: GridSpec, lam) -> DataFrame:
    """The same mesh, many blocks at a time in numpy: the fast engine for dense blocks."""
    keys = _keys(mc)
    lengths = np.array([len(t) for t in cube_cases()])
    flat = np.array([t for tris in cube_cases() for t in tris], dtype=np.int64).reshape(-1, 3)
    begin = np.cumsum(lengths) - lengths
    corner, edge = np.array(CORNERS), np.array(EDGES)
    side, nx, ny = spec.side, spec.nx, spec.ny
    need = [*keys, "mc_id", "bx", "by", "bz", "lx", "ly", "lz", "values"]

    def stack(v, bx, by, bz):
        """All blocks of one shape at once: v is (block, z, y, x)."""
        n, lz, ly, lx = v.shape
        cut = [v[:, c[2] : lz - 1 + c[2], c[1] : ly - 1 + c[1], c[0] : lx - 1 + c[0]] for c in CORNERS]
        case = np.zeros(cut[0].shape, dtype=np.int64)
        for i, x in enumerate(cut):
            case |= (x >= lam).astype(np.int64) << i
        case = case.ravel()
        live = np.flatnonzero(lengths[case])
        values8 = np.stack([c.ravel()[live] for c in cut], 1)
        whole = ~np.isnan(values8).any(axis=1)
        live, values8 = live[whole], values8[whole]
        count = lengths[case[live]]
        owner = np.repeat(np.arange(len(live)), count)
        tri = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
        tris = flat[begin[case[live[owner]]] + tri]
        block, cell = np.divmod(live[owner], (lx - 1) * (ly - 1) * (lz - 1))
        z, r = np.divmod(cell, (lx - 1) * (ly - 1))
        y, x = np.divmod(r, lx - 1)
        base = np.stack([x + bx[block] * side, y + by[block] * side, z + bz[block] * side], 1)
        cols = [block, cell.astype(np.int32), tri.astype(np.int32)]
        for k in range(3):
            a, b = edge[tris[:, k], 0], edge[tris[:, k], 1]
            p, q = base + corner[a], base + corner[b]
            va, vb = values8[owner, a], values8[owner, b]
            t = (float(lam) - va) / (vb - va)
            cols += [p[:, 0] + nx * (p[:, 1] + ny * p[:, 2]), q[:, 0] + nx * (q[:, 1] + ny * q[:, 2]), *(p + t[:, None] * (q - p)).T]
        return cols

    def run(batches):
        for whole in batches:
            for batch in (whole.slice(i, 256) for i in range(0, whole.num_rows, 256)):
                col = {n: batch.column(i) for i, n in enumerate(need)}
                num = {n: col[n].to_numpy(zero_copy_only=False) for n in need if n != "values"}
                ends = np.cumsum([0, *col["values"].value_lengths().to_pylist()])
                flat_values = col["values"].flatten().to_numpy(zero_copy_only=False).astype(float)
                shapes = np.stack([num["lz"], num["ly"], num["lx"]], 1)
                for shape in np.unique(shapes, axis=0):
                    rows = np.flatnonzero((shapes == shape).all(axis=1))
                    size = int(shape.prod())
                    v = flat_values[ends[rows][:, None] + np.arange(size)].reshape(len(rows), *shape)
                    c = stack(v, *(num[k][rows].astype(np.int64) for k in ("bx", "by", "bz")))
                    if not len(c[0]):
                        continue
                    at = rows[c[0]]
                    edges = [pa.StructArray.from_arrays([pa.array(c[3 + 5 * k]), pa.array(c[4 + 5 * k])], ["a", "b"]) for k in range(3)]
                    head = [pa.array(num[k][at].astype(np.int32)) for k in keys]
                    body = [x for k in range(3) for x in (edges[k], *(pa.array(np.ascontiguousarray(w)) for w in c[5 + 5 * k : 8 + 5 * k]))]
                    yield pa.RecordBatch.from_arrays([*head, pa.array(num["mc_id"][at].astype(np.int64)), pa.array(c[1]), pa.array(c[2]), *body], names=[*keys, "mc_id", "cell", "tri", *(x for k in range(3) for x in (f"e{k}", f"x{k}", f"y{k}", f"z{k}"))])

    schema = "".join(f"{k} int, " for k in keys) + "mc_id long, cell int, tri int" + "".join(f", e{k} struct<a:long,b:long>, x{k} double, y{k} double, z{k} double" for k in range(3))
    return mc.select(*need).mapInArrow(run, schema)


def tet_cells(mc: DataFrame) -> DataFrame:
    """Cells of clustered tetrahedra with positive orientation: mc_id, cell, verts."""
    d = mc.select(*_keys(mc), "mc_id", F.explode("cells").alias("c")).select(*_keys(mc), "mc_id", F.col("c.cell_id").alias("cell"), F.col("c.verts").alias("verts"))
    p = lambda i, f: F.get("verts", i)[f]
    d1, d2, d3 = ([p(i, f) - p(0, f) for f in "xyz"] for i in (1, 2, 3))
    det = d1[0] * (d2[1] * d3[2] - d2[2] * d3[1]) - d1[1] * (d2[0] * d3[2] - d2[2] * d3[0]) + d1[2] * (d2[0] * d3[1] - d2[1] * d3[0])
    turned = F.when(det < 0, F.array(F.get("verts", 0), F.get("verts", 2), F.get("verts", 1), F.get("verts", 3))).otherwise(F.col("verts"))
    return d.withColumn("verts", turned)


def cube_tets(mc: DataFrame, spec: GridSpec) -> DataFrame:
    """Cells of a structured grid, each cut into six tetrahedra along one diagonal."""
    d = cells_of(mc, spec)
    vert = lambda c: F.struct(
        ((F.col("x") + CORNERS[c][0]) + spec.nx * ((F.col("y") + CORNERS[c][1]) + spec.ny * (F.col("z") + CORNERS[c][2]).cast("long"))).cast("long").alias("vid"),
        *[(F.col(a) + CORNERS[c][i]).cast("double").alias(a) for i, a in enumerate("xyz")],
        F.get("corners", c).cast("double").alias("v"),
    )
    tets = F.array(*[F.array(*[vert(c) for c in t]) for t in cube_tetrahedra()])
    return d.select(*_keys(mc), "mc_id", F.posexplode(tets).alias("n", "verts"), "cell").select(*_keys(mc), "mc_id", (F.col("cell").cast("long") * 6 + F.col("n")).alias("cell"), "verts")


def tet_case(lam) -> Column:
    return case_of(F.transform("verts", lambda p: p["v"]), lam, 4)


def tet_triangle_count(cells: DataFrame, lam) -> DataFrame:
    sizes = F.array(*[F.lit(len(t)) for t in tet_cases()])
    d = cells.withColumn("case", tet_case(lam)).where((F.col("case") > 0) & (F.col("case") < 15))
    return d.agg(F.count(F.lit(1)).alias("active_cells"), F.coalesce(F.sum(F.get(sizes, F.col("case"))), F.lit(0)).cast("long").alias("triangles"))


def marching_tets(cells: DataFrame, lam) -> DataFrame:
    """Mesh of tetrahedra cells (tet_cells or cube_tets)."""
    table = F.broadcast(case_table(cells.sparkSession, "tet").where("case > 0 and case < 15"))
    d = cells.withColumn("case", tet_case(lam)).join(table, "case").select(*_keys(cells), "mc_id", "cell", "verts", F.posexplode("tris").alias("tri", "t"))
    first, second = (F.array(*[F.lit(e[i]) for e in TET_EDGES]) for i in (0, 1))
    out = []
    for n, e in enumerate("abc"):
        p, q = F.get("verts", F.get(first, F.col(f"t.{e}"))), F.get("verts", F.get(second, F.col(f"t.{e}")))
        low, high = F.when(p["vid"] <= q["vid"], p).otherwise(q), F.when(p["vid"] <= q["vid"], q).otherwise(p)
        out.append(F.struct(low["vid"].alias("a"), high["vid"].alias("b")).alias(f"e{n}"))
        out += [_point(low[a], high[a], low["v"], high["v"], lam).alias(f"{a}{n}") for a in "xyz"]
    return d.select(*_keys(cells), "mc_id", "cell", "tri", *out)


def weld(mesh: DataFrame) -> DataFrame:
    """Distinct points by edge key: a, b, x, y, z, uses."""
    corner = F.explode(F.array(*[F.struct(F.col(f"e{k}.a").alias("a"), F.col(f"e{k}.b").alias("b"), *[F.col(f"{c}{k}").alias(c) for c in "xyz"]) for k in range(3)])).alias("p")
    return mesh.select(corner).groupBy("p.a", "p.b").agg(F.min("p.x").alias("x"), F.min("p.y").alias("y"), F.min("p.z").alias("z"), F.count(F.lit(1)).alias("uses"))


def _cross() -> tuple[Column, Column, Column]:
    u, w = ([F.col(f"{c}{k}") - F.col(f"{c}0") for c in "xyz"] for k in (1, 2))
    return u[1] * w[2] - u[2] * w[1], u[2] * w[0] - u[0] * w[2], u[0] * w[1] - u[1] * w[0]


def mesh_measures(mesh: DataFrame) -> DataFrame:
    """One row: triangles, points, edges, open_edges, euler, area, volume."""
    n = _cross()
    area = F.sqrt(n[0] * n[0] + n[1] * n[1] + n[2] * n[2]) / 2
    volume = (F.col("x0") * n[0] + F.col("y0") * n[1] + F.col("z0") * n[2]) / 6
    t = mesh.agg(F.count(F.lit(1)).alias("triangles"), F.sum(area).alias("area"), F.sum(volume).alias("volume"))
    p = weld(mesh).agg(F.count(F.lit(1)).alias("points"))
    pair = lambda i, j: F.struct(F.least(f"e{i}", f"e{j}").alias("p"), F.greatest(f"e{i}", f"e{j}").alias("q"))
    e = mesh.select(F.explode(F.array(pair(0, 1), pair(1, 2), pair(2, 0))).alias("s")).groupBy("s").count()
    e = e.agg(F.count(F.lit(1)).alias("edges"), F.count(F.when(F.col("count") != 2, 1)).alias("open_edges"))
    one = t.join(p).join(e)
    return one.withColumn("euler", F.col("points") - F.col("edges") + F.col("triangles"))


def shade(mesh: DataFrame, light: tuple[float, float, float] = (0.0, 0.0, 1.0)) -> DataFrame:
    """mesh with shade 0..255: the angle between normal and light."""
    n = _cross()
    size = F.sqrt(n[0] * n[0] + n[1] * n[1] + n[2] * n[2])
    dot = F.abs(n[0] * light[0] + n[1] * light[1] + n[2] * light[2]) / size
    return mesh.withColumn("shade", F.when(size > 0, F.round(255 * dot)).otherwise(0).cast("int"))
