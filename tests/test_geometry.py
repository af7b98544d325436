from math import pi

import numpy as np
import pytest
from pyspark.sql import functions as F

from isospark.functions.trees import zorder_key
from isospark.operators import blocks, mesh, raster, spanspace
from isospark.operators.cases import cube_cases, cube_tetrahedra, tet_cases
from isospark.plans.workloads import CAMERA, ship_mesh
from isospark.sources import datasets as D


def test_case_tables():
    c = cube_cases()
    assert sum(bool(x) for x in c) == 254 and max(map(len, c)) == 5 and sum(map(len, c)) == 820
    assert [len(t) for t in tet_cases()] == [0, 1, 1, 2, 1, 2, 2, 1, 1, 2, 2, 1, 2, 1, 1, 0]
    assert len(cube_tetrahedra()) == 6


def surface(spark, kind, engine="columns", n=17, scale=1.0):
    vol, spec = D.analytic(spark, kind, n, scale)
    mc = blocks.drop_constant(blocks.cut_metacells(vol, spec))
    return mesh.triangulate(spanspace.active(mc, 0.0, strict=True), spec, 0.0, engine), spec, vol


@pytest.mark.parametrize("engine", ["columns", "arrow"])
def test_sphere(spark, engine):
    m, _, _ = surface(spark, "sphere", engine)
    r = mesh.mesh_measures(m).first()
    assert r.open_edges == 0 and r.euler == 2 and r.triangles == 1448
    assert r.area / (4 * pi * 6.2**2) - 1 == pytest.approx(-0.0081, abs=0.001)
    assert r.volume / (4 / 3 * pi * 6.2**3) - 1 == pytest.approx(-0.0153, abs=0.001)


def test_error_falls_with_the_square_of_the_step(spark):
    errors = []
    for n, scale in ((17, 1.0), (33, 2.0)):
        r = mesh.mesh_measures(surface(spark, "sphere", "arrow", n, scale)[0]).first()
        errors.append(abs(r.volume / (4 / 3 * pi * (6.2 * scale) ** 3) - 1))
    assert 3.3 < errors[0] / errors[1] < 4.7


def test_torus_plane_saddle(spark):
    t = mesh.mesh_measures(surface(spark, "torus")[0]).first()
    assert t.open_edges == 0 and t.euler == 0
    p = mesh.mesh_measures(surface(spark, "plane")[0]).first()
    assert p.area == pytest.approx(16 * 16) and p.euler == 1
    assert surface(spark, "saddle")[0].count() > 100


def test_engines_and_undivided_grid_agree(spark):
    m, spec, vol = surface(spark, "torus")
    a = surface(spark, "torus", "arrow")[0]
    key = lambda d: sorted((r.mc_id, r.cell, r.tri, r.e0, r.e1, r.e2, r.x0, r.y1, r.z2) for r in d.collect())
    assert key(m) == key(a)
    one = blocks.GridSpec(17, 17, 17, side=16, scalar="double")
    whole = mesh.triangulate(blocks.cut_metacells(vol, one), one, 0.0, "arrow")
    points = lambda d: sorted((r.a, r.b, r.x, r.y, r.z) for r in mesh.weld(d).collect())
    assert points(m) == points(whole) and m.count() == whole.count()


def test_tetrahedra(spark):
    vol, spec = D.analytic(spark, "sphere")
    mc = spanspace.active(blocks.cut_metacells(vol, spec), 0.0, True)
    tets = mesh.cube_tets(mc, spec)
    m = mesh.marching_tets(tets, 0.0)
    r = mesh.mesh_measures(m).first()
    assert r.open_edges == 0 and r.euler == 2 and r.volume / (4 / 3 * pi * 6.2**3) == pytest.approx(1, abs=0.02)
    assert mesh.tet_triangle_count(tets, 0.0).first().triangles == r.triangles
    cubes = {(x.mc_id, x.cell) for x in mesh.active_cells(mc, spec, 0.0).collect()}
    assert {(x.mc_id, x.cell // 6) for x in m.select("mc_id", "cell").collect()} == cubes


def test_missing_vertices_make_cells_inactive(spark):
    spec = blocks.GridSpec(3, 3, 3, side=2, scalar="double")
    vol = D.all_vertices(spark, spec).withColumn("v", F.when((F.col("x") == 0) & (F.col("y") == 0) & (F.col("z") == 0), float("nan")).when((F.col("x") == 2) & (F.col("y") == 2) & (F.col("z") == 2), None).otherwise(F.col("x") * 1.0))
    mc = blocks.cut_metacells(vol, spec)
    row = mc.first()
    assert (row.vmin, row.vmax) == (0.0, 2.0)
    assert mesh.active_cells(mc, spec, 0.5).count() == 3  # four cells cross x = 0.5, one has the NaN
    assert mesh.triangulate(mc, spec, 0.5, "arrow").count() == mesh.triangulate(mc, spec, 0.5).count() == 6


def test_edge_blocks_are_short(spark):
    spec = blocks.GridSpec(6, 5, 2, side=4)
    mc = blocks.cut_metacells(D.all_vertices(spark, spec).withColumn("v", (F.col("x") + F.col("y")).cast("long")), spec).collect()
    assert {(r.mc_id, r.lx, r.ly, r.lz, len(r["values"])) for r in mc} == {(0, 5, 5, 2, 50), (1, 2, 5, 2, 20)}


def test_records(spark, sf):
    assert blocks.record_bytes(8, 1) == 734
    mc = D.ship_metacells(spark, sf, D.SHIP_CUBE_8)
    back = blocks.decode_records(blocks.encode_records(mc, 1), 1)
    key = lambda d: sorted((r.mc_id, r.vmin, tuple(r["values"])) for r in d.collect())
    assert key(mc) == key(back)
    full = blocks.encode_records(mc, 1).where("lx = 9 and ly = 9 and lz = 9").select(F.octet_length("record")).distinct().collect()
    assert [r[0] for r in full] == [734]


def test_quantised_answers_cover(spark, sf):
    from isospark.plans.workloads import kept

    iv = kept(spark, sf, "order_price")
    q = blocks.quantise(iv, 8, 0, 12_000_000.0)
    lam = 5_267_917
    step = lam * 255 / 12_000_000.0
    exact = {r.mc_id for r in spanspace.active(iv, lam).collect()}
    assert exact <= {r.mc_id for r in spanspace.active(q, step).collect()}
    assert blocks.quantise_depth(iv, 4).where("vmin > vmax").isEmpty()


def test_frames_merge_to_the_same_picture(spark, sf, tmp_path):
    key = lambda d: sorted((r.px, r.py, r.depth, r.shade, r.mc_id, r.cell, r.tri) for r in d.collect())
    want = key(raster.composite(raster.render(ship_mesh(spark, sf, 90, 1), CAMERA)))
    assert len(want) > 500
    for p in (2, 4, 8):
        frames = raster.render(ship_mesh(spark, sf, 90, p), CAMERA)
        assert key(raster.composite(frames)) == want
    assert key(raster.composite_tree(frames, 8, 3)) == want
    tiles = raster.tile_frames(frames, CAMERA)
    assert key(tiles) == want and {r.tile for r in tiles.collect()} <= {0, 1, 2, 3}
    from isospark.sources.sinks import write_frame_image, write_mesh_text

    assert write_frame_image(raster.composite(frames), CAMERA.w, CAMERA.h, str(tmp_path / "f.pgm")) == len(want)
    assert (tmp_path / "f.pgm").stat().st_size == CAMERA.w * CAMERA.h + len(f"P5 {CAMERA.w} {CAMERA.h} 255\n")
    m = ship_mesh(spark, sf, 90, 2)
    write_mesh_text(m, str(tmp_path / "mesh"))
    assert spark.read.text(str(tmp_path / "mesh")).count() == m.count()
    assert raster.merge_bytes(16, 1024, 1024) == 16 * 1024 * 1024 * 8


def test_zorder_key_keeps_neighbours_together(spark):
    d = spark.range(64).select((F.col("id") % 4).alias("x"), (F.expr("id div 4") % 4).alias("y"), F.expr("id div 16").alias("z"))
    keys = {(r.x, r.y, r.z): r.k for r in d.withColumn("k", zorder_key(F.col("x"), F.col("y"), F.col("z"), 2)).collect()}
    assert sorted(keys.values()) == list(range(64)) and keys[(1, 1, 1)] == 7


def test_rawvolume(spark, sf, tmp_path):
    from isospark.sources.rawvolume import RawVolume, write_rawvolume

    rows = D.ship_cube(spark, sf).collect()
    rows.sort(key=lambda r: (r.z, r.y, r.x))
    for width, scale in ((1, 1), (2, 100), (4, 100_000)):
        path = str(tmp_path / f"v{width}.raw")
        write_rawvolume(path, [r.v * scale for r in rows], width)
        spark.dataSource.register(RawVolume)
        read = spark.read.format("rawvolume").options(path=path, nx=65, ny=33, nz=33, width=width, side=4, layers=2).load()
        # slabs overlap by one plane: a plane is whole in every slab that holds it
        got = sorted({(r.z, r.y, r.x, r.v) for r in read.collect()})
        assert got == [(r.z, r.y, r.x, r.v * scale) for r in rows]
    assert read.where("z = 5").count() == 65 * 33
    from isospark.sources.rawvolume import RawVolumePushdown

    spark.dataSource.register(RawVolumePushdown)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    try:
        pushed = spark.read.format("rawvolume_pushdown").options(path=path, nx=65, ny=33, nz=33, width=4, side=4, layers=2).load().where("z >= 9 and z < 12")
        assert pushed.count() == 3 * 65 * 33 and pushed.rdd.getNumPartitions() == 1
    finally:
        spark.conf.unset("spark.sql.python.filterPushdown.enabled")
    assert read.select("slab").distinct().count() == 4


@pytest.mark.parametrize("nx, ny, nz, side", [(19, 10, 17, 8), (9, 9, 9, 8), (21, 14, 12, 4), (5, 2, 3, 8)])
def test_blocks_from_the_file_equal_blocks_from_rows(spark, tmp_path, nx, ny, nz, side):
    rng = np.random.default_rng(nx)
    spec = blocks.GridSpec(nx, ny, nz, side)
    v = rng.integers(0, 4, (nz, ny, nx))
    v[:9, :9, :9] = 3
    rows = [(0, x, y, z, int(v[z, y, x])) for z in range(nz) for y in range(ny) for x in range(nx)]
    volume = spark.createDataFrame(rows, "step int, x int, y int, z int, v long")
    want = sorted(map(tuple, blocks.drop_constant(blocks.cut_metacells(volume, spec)).collect()))
    for width, kind in ((1, "u1"), (2, "<i2"), (4, "<i4")):
        path = str(tmp_path / f"{width}.raw")
        v.astype(kind).tofile(path)
        assert sorted(map(tuple, blocks.cut_raw(spark, path, spec, width, layers_per_task=2).collect())) == want
    path = str(tmp_path / "f.raw")
    f = np.where(v == 2, np.nan, v / 4).astype("<f4")
    f.tofile(path)
    got = {r.mc_id: r for r in blocks.cut_raw(spark, path, spec, dtype="<f4").collect()}
    for r in blocks.drop_constant(blocks.cut_metacells(volume.withColumn("v", F.when(F.col("v") != 2, F.col("v") / 4)), spec)).collect():
        assert tuple(got.pop(r.mc_id)) == tuple(r)
    assert not got


def test_blocks_with_missing_and_double_vertices(spark):
    spec = blocks.GridSpec(10, 9, 5, 4)
    rows = [(x, y, z, 100 * x + 10 * y + z) for x in range(10) for y in range(9) for z in range(5) if (x + y + z) % 3]
    volume = spark.createDataFrame(rows + rows[:40], "x int, y int, z int, v long")
    known = {r[:3]: r[3] for r in rows}
    for r in blocks.cut_metacells(volume, spec).collect():
        assert r["values"] == [known.get((r.bx * 4 + i % r.lx, r.by * 4 + i // r.lx % r.ly, r.bz * 4 + i // (r.lx * r.ly))) for i in range(r.lx * r.ly * r.lz)]


def test_only_pixels_are_exchanged(spark, sf):
    from isospark.operators.isosurface import isosurface
    from isospark.shared import materialise

    mc = blocks.drop_constant(D.ship_metacells(spark, sf)).withColumn("disk", F.pmod("mc_id", F.lit(4)).cast("int"))
    plan = isosurface(materialise(mc, "store"), D.SHIP_CUBE, 90, cam=CAMERA, p=4)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning(px") == plan.count("Exchange") == 1 and "SortAggregate" not in plan


def test_whole_pipeline_and_phases(spark, sf):
    from isospark.functions.aggregates import front_shade, mesh_volume
    from isospark.operators import compact_index, stripe
    from isospark.operators.isosurface import isosurface, timed_isosurface
    from isospark.shared import materialise

    mc = blocks.drop_constant(D.ship_metacells(spark, sf))
    disks = stripe.stripe(mc.select("mc_id", "vmin", "vmax"), 4).select("mc_id", "disk")
    store = materialise(mc.join(disks, "mc_id"), "store")
    key = lambda d: sorted((r.px, r.py, r.depth, r.mc_id, r.cell, r.tri) for r in d.collect())
    local = isosurface(store, D.SHIP_CUBE, 90, cam=CAMERA, p=4)
    index = compact_index.build_compact_index(store)
    assert key(local) == key(isosurface(index, D.SHIP_CUBE, 90, cam=CAMERA)) != []
    assert isosurface(store, D.SHIP_CUBE, 90, "cells").count() <= isosurface(store, D.SHIP_CUBE, 90, "mesh").count()
    r = timed_isosurface(store, D.SHIP_CUBE, 90, CAMERA, p=4, serial_seconds=1.0)
    assert {"retrieval", "triangulation", "rendering", "compositing", "total", "mtri_s", "speedup"} <= r.keys() and r["triangles"] > 0
    m, _, _ = surface(spark, "sphere")
    corners = [f"{a}{k}" for k in range(3) for a in "xyz"]
    v = m.groupBy("mc_id").agg(mesh_volume(*corners).alias("v")).agg(F.sum("v")).first()[0]
    assert v == pytest.approx(mesh.mesh_measures(m).first().volume)
    frags = raster.fragments(isosurface(store, D.SHIP_CUBE, 90, "mesh"), CAMERA)
    assert frags.groupBy("px", "py").agg(front_shade("depth", "shade").alias("s")).count() == local.count()


def both_measures(spark, path):
    """The row of mesh_measures_sphere on a folder with lineitem.parquet, by the engine and by SQL."""
    import duckdb

    from isospark.plans import catalog

    con = duckdb.connect()
    file = path / "lineitem.parquet"
    con.execute(f"create view lineitem as select * from '{file / '*.parquet' if file.is_dir() else file}'")
    want = con.sql(catalog.oracle_sql()["mesh_measures_sphere"])
    row = catalog.queries()["mesh_measures_sphere"](spark, str(path)).first().asDict()
    assert [row] == [dict(zip(want.columns, w)) for w in want.fetchall()]
    return row


def test_sphere_measures_come_from_the_lines(spark, sf01, tmp_path):
    from pathlib import Path

    r = both_measures(spark, Path(sf01))
    assert r["open_edges"] == 0 and r["euler"] == 2
    u = (np.arange(200) + 0.5) / 200
    share = (np.multiply.outer(np.multiply.outer(4 * u * (1 - u), 4 * u * (1 - u)), 4 * u * (1 - u)) >= 0.25).mean()  # of even, independent lines
    assert r["volume"] == pytest.approx(share * 2498 / 40 * 33 * 33, rel=0.03)
    lines = D.table(spark, sf01, "lineitem")
    lines.where("l_shipdate < '1998-01-01'").write.parquet(str(tmp_path / "early" / "lineitem.parquet"))
    early = both_measures(spark, tmp_path / "early")
    assert early["open_edges"] == 0 and early["euler"] == 2 and early["volume"] < 0.6 * r["volume"]
    lines.limit(0).write.parquet(str(tmp_path / "none" / "lineitem.parquet"))
    none = both_measures(spark, tmp_path / "none")
    assert none["triangles"] == none["points"] == none["euler"] == 0 and none["area"] is none["volume"] is None


def test_depths_equal_counted_pairs(spark, tmp_path):
    rng = np.random.default_rng(5)
    days = [-900, -45, -1, 0, 39, 40, 2599, 2600, 9000, *rng.integers(0, 2600, 200).tolist()]
    rows = [(int(p), int(s), d) for d, p, s in zip(days, rng.integers(-70, 4000, len(days)), rng.integers(-70, 400, len(days)))]
    odd = [(None, 1, 5), (1, None, 5), (1, 1, None), (None, None, None)]
    lines = spark.createDataFrame(rows + odd + rows[:3], "l_partkey long, l_suppkey long, d int")
    lines = lines.select("l_partkey", "l_suppkey", F.expr("cast(date_add(date '1995-01-01', d) as timestamp)").alias("l_shipdate"))
    lines.write.parquet(str(tmp_path / "lineitem.parquet"))
    bins = np.array([(min(64, max(0, d // 40)), p % 33, s % 33) for p, s, d in rows + rows[:3]])
    got = D.ship_depth(spark, str(tmp_path)).collect()
    assert len(got) == len({(r.x, r.y, r.z) for r in got}) == 66 * 34 * 34
    for r in got:
        at = np.array([r.x, r.y, r.z])
        pairs = int((bins < at).all(1).sum()) * int((bins >= at).all(1).sum())
        assert r.v == pytest.approx(64 * pairs / len(bins) ** 2, rel=1e-12)
        assert r.v == 0 or (at > 0).all() and (at < (65, 33, 33)).all()
    both_measures(spark, tmp_path)
