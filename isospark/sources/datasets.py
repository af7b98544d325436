"""Scalar fields on the given tables: volumes, unstructured cells and intervals, all integers exact.

Each interval relation is mc_id, vmin, vmax (with step where the field changes in time),
constant blocks still in it; `kept` drops them. Every statement of a field names its
columns, so the scans read no others.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.blocks import GridSpec, cluster_cells, cut_metacells, drop_constant, intervals_only

SHIP_CUBE = GridSpec(65, 33, 33, side=4)
SHIP_CUBE_8 = GridSpec(65, 33, 33, side=8)
SHIP_DEPTH = GridSpec(66, 34, 34, side=4, scalar="double")
EVENT_CUBE = GridSpec(25, 17, 5, side=4)
VEC_BLOCK = GridSpec(4, 4, 4, side=3, scalar="double")
EVENT_TYPES = 5


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


def days(c: str) -> Column:
    return F.datediff(F.col(c).cast("date"), F.lit("1995-01-01").cast("date")).cast("long")


def _by_order(spark: SparkSession, sf_dir: str, scalar: Column) -> DataFrame:
    d = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("mc_id"), scalar.alias("v"))
    return d.groupBy("mc_id").agg(F.min("v").alias("vmin"), F.max("v").alias("vmax"))


def order_qty(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_order(spark, sf_dir, F.col("l_quantity").cast("int").cast("long"))


def order_date(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_order(spark, sf_dir, days("l_shipdate"))


def order_price(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_order(spark, sf_dir, cents("l_extendedprice"))


def vec_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("mc_id"), F.array_min("embedding").cast("double").alias("vmin"), F.array_max("embedding").cast("double").alias("vmax"))


def vec_metacells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors as ready-made blocks of 4x4x4 vertices, x fastest."""
    e = table(spark, sf_dir, "embeddings")
    zero = [F.lit(0).alias(c) for c in ("bx", "by", "bz")]
    four = [F.lit(4).alias(c) for c in ("lx", "ly", "lz")]
    values = F.col("embedding").cast("array<double>")
    return e.select(F.col("vec_id").alias("mc_id"), *zero, *four, F.array_min(values).alias("vmin"), F.array_max(values).alias("vmax"), values.alias("values"))


def event_day() -> Column:
    return (F.dayofmonth("ts") - 1).cast("int")


def event_user_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "events").select(event_day().alias("step"), F.col("user_id").alias("mc_id"), cents("value").alias("v"))
    return d.groupBy("step", "mc_id").agg(F.min("v").alias("vmin"), F.max("v").alias("vmax"))


def running_cube(counts: DataFrame, spec: GridSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """by, x, y, z, c on all vertices of the grid -> c summed along all three axes."""
    for axis, others in (("x", ("y", "z")), ("y", ("x", "z")), ("z", ("x", "y"))):
        along = Window.partitionBy(*by, *others).orderBy(axis).rowsBetween(Window.unboundedPreceding, 0)
        counts = counts.withColumn("c", F.sum("c").over(along))
    return counts


def all_vertices(spark: SparkSession, spec: GridSpec, steps: int = 0) -> DataFrame:
    n = spec.nx * spec.ny * spec.nz
    d = spark.range(n * max(1, steps)).select(F.expr(f"id div {n}").cast("int").alias("step"), (F.col("id") % n).alias("i"))
    d = d.select("step", (F.col("i") % spec.nx).cast("int").alias("x"), (F.expr(f"i div {spec.nx}") % spec.ny).cast("int").alias("y"), F.expr(f"i div {spec.nx * spec.ny}").cast("int").alias("z"))
    return d if steps else d.drop("step")


def ship_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    """65 x 33 x 33 vertices: lines shipped up to a date, part and supplier, scaled to 0..255."""
    d = table(spark, sf_dir, "lineitem").select(F.expr("cast(datediff(cast(l_shipdate as date), date '1995-01-01') div 40 as int)").alias("x"), (F.col("l_partkey") % 33).cast("int").alias("y"), (F.col("l_suppkey") % 33).cast("int").alias("z"))
    hits = d.groupBy("x", "y", "z").agg(F.count(F.lit(1)).alias("c"))
    full = all_vertices(spark, SHIP_CUBE).join(hits, ["x", "y", "z"], "left").na.fill(0, ["c"])
    cube = running_cube(full, SHIP_CUBE)
    top = hits.agg(F.sum("c").alias("top"))  # the far corner holds all lines
    return cube.join(F.broadcast(top)).select("x", "y", "z", F.expr("(255 * c) div top").alias("v"))


def ship_depth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """66 x 34 x 34 corners of 65 x 33 x 33 bins of lines: how deep a corner lies among the lines, 0 on the hull, about 1 at the medians.

    64 times the share of pairs of lines with the first below the corner and the second at or above it, on all of date,
    part and supplier; so every surface above 0 is closed. The bins at both ends of the dates hold all earlier and later
    lines; a line without one of the three takes no part.
    """
    d = table(spark, sf_dir, "lineitem").dropna(subset=["l_shipdate", "l_partkey", "l_suppkey"])
    hits = d.groupBy(F.least(F.lit(64), F.greatest(F.lit(0), F.floor(days("l_shipdate") / 40))).cast("int").alias("x"), F.pmod("l_partkey", F.lit(33)).cast("int").alias("y"), F.pmod("l_suppkey", F.lit(33)).cast("int").alias("z")).agg(F.count(F.lit(1)).alias("c"))
    cube = all_vertices(spark, SHIP_DEPTH).join(hits, ["x", "y", "z"], "left").na.fill(0, ["c"]).select("x", "y", "z", F.col("c").alias("low"), F.col("c").alias("high"))
    for axis, others in (("x", ("y", "z")), ("y", ("x", "z")), ("z", ("x", "y"))):
        w = Window.partitionBy(*others).orderBy(axis)
        cube = cube.withColumns({"low": F.coalesce(F.sum("low").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)), "high": F.sum("high").over(w.rowsBetween(0, Window.unboundedFollowing))})
    n = cube.agg(F.nullif(F.max("high"), F.lit(0)).alias("n"))  # all lines lie above the first corner
    return cube.join(F.broadcast(n)).select("x", "y", "z", F.expr("64 * (low / n) * (high / n)").alias("v"))


def event_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """step, x, y, z, c with a row for every vertex: events of a day by hour, user slot and type."""
    types = table(spark, sf_dir, "events").select("event_type").distinct()
    z = types.alias("a").join(types.alias("b"), F.col("b.event_type") < F.col("a.event_type"), "left").groupBy("a.event_type").agg(F.count("b.event_type").cast("int").alias("z"))
    d = table(spark, sf_dir, "events").join(F.broadcast(z), "event_type")
    hits = d.groupBy(event_day().alias("step"), (F.hour("ts") + 1).alias("x"), (F.col("user_id") % 16 + 1).cast("int").alias("y"), "z").agg(F.count(F.lit(1)).alias("c"))
    return all_vertices(spark, EVENT_CUBE, 30).join(hits, ["step", "x", "y", "z"], "left").na.fill(0, ["c"])


def event_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return running_cube(event_counts(spark, sf_dir), EVENT_CUBE, ("step",)).withColumnRenamed("c", "v")


def ship_metacells(spark: SparkSession, sf_dir: str, spec: GridSpec = SHIP_CUBE) -> DataFrame:
    return cut_metacells(ship_cube(spark, sf_dir), spec)


def ship_intervals(spark: SparkSession, sf_dir: str, spec: GridSpec = SHIP_CUBE) -> DataFrame:
    return intervals_only(ship_cube(spark, sf_dir), spec).select("mc_id", "vmin", "vmax")


def event_metacells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut_metacells(event_cube(spark, sf_dir), EVENT_CUBE)


def event_intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    return intervals_only(event_cube(spark, sf_dir), EVENT_CUBE).select("step", "mc_id", "vmin", "vmax")


def text_volume(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Code points of whole documents, folded to planes of 16 x 16 vertices, as many planes as a text needs."""
    d = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("int").alias("step"), F.posexplode(F.split("text", "")).alias("i", "ch")).where("ch <> ''")
    return d.select("step", (F.col("i") % 16).alias("x"), (F.expr("i div 16") % 16).cast("int").alias("y"), F.expr("i div 256").cast("int").alias("z"), F.ascii("ch").cast("long").alias("v"))


def text_intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """step, mc_id, vmin, vmax of disjoint 4 x 4 x 4-vertex blocks."""
    v = text_volume(spark, sf_dir)
    mc = F.expr("x div 4 + 4 * (y div 4) + 16 * (z div 4)")
    return v.groupBy("step", mc.alias("mc_id")).agg(F.min("v").alias("vmin"), F.max("v").alias("vmax"))


def line_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four consecutive lines of an order as a tetrahedron; block: eight orders."""
    order = ["l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity"]
    w = Window.partitionBy("l_orderkey").orderBy(*order)
    d = table(spark, sf_dir, "lineitem").select("l_orderkey", *order)
    place = F.row_number().over(w)
    p = F.struct((F.col("l_orderkey") * 64 + place).alias("vid"), F.col("l_partkey").cast("double").alias("x"), F.col("l_suppkey").cast("double").alias("y"), days("l_shipdate").cast("double").alias("z"), F.col("l_quantity").alias("v"))
    d = d.select("l_orderkey", place.alias("n"), p.alias("p"), *order)
    four = F.array(F.col("p"), *[F.lead("p", k).over(w) for k in (1, 2, 3)])
    d = d.select("l_orderkey", "n", four.alias("verts"), F.lead("p", 3).over(w).alias("last")).where("last is not null")
    return d.select((F.col("l_orderkey") * 64 + F.col("n")).alias("cell_id"), "verts")


def line_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cluster_cells(line_cells(spark, sf_dir), F.expr("cell_id div 512"))


def doc_len(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents").groupBy("lang", "source").agg(F.min("n_chars").alias("vmin"), F.max("n_chars").alias("vmax"))
    return d.select(F.concat_ws("/", "lang", "source").alias("mc_id"), "lang", "source", "vmin", "vmax")


def conv_len(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = F.char_length(F.coalesce("text", F.lit(""))).cast("long")
    return table(spark, sf_dir, "conversations").groupBy(F.col("conv_id").alias("mc_id")).agg(F.min(n).alias("vmin"), F.max(n).alias("vmax"))


def nation_bal(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "customer").groupBy("c_nationkey", "c_mktsegment").agg(F.min(cents("c_acctbal")).alias("vmin"), F.max(cents("c_acctbal")).alias("vmax"))
    return d.select(F.concat_ws("/", F.col("c_nationkey").cast("string"), "c_mktsegment").alias("mc_id"), "c_nationkey", "c_mktsegment", "vmin", "vmax")


def kept(iv: DataFrame) -> DataFrame:
    return drop_constant(iv)


INTERVALS = {"order_qty": order_qty, "order_date": order_date, "order_price": order_price, "vec_block": vec_block, "event_user_day": event_user_day, "ship_cube": ship_intervals, "event_cube": event_intervals, "text_bytes": text_intervals, "doc_len": doc_len, "conv_len": conv_len, "nation_bal": nation_bal}


def analytic(spark: SparkSession, kind: str, n: int = 17, scale: float = 1.0) -> tuple[DataFrame, GridSpec]:
    """Closed-form fields on n**3 vertices, zero on the surface, positive inside."""
    spec = GridSpec(n, n, n, side=4, scalar="double")
    c = (n - 1) / 2
    x, y, z = (F.col(a).cast("double") - F.lit(c + s) for a, s in zip("xyz", (0.03, 0.11, -0.1)))
    f = {
        "sphere": F.lit(6.2 * scale) - F.sqrt(x * x + y * y + z * z),
        "plane": F.lit(0.25) - z,
        "torus": F.lit(2.1 * scale) - F.sqrt(F.pow(F.sqrt(x * x + y * y) - F.lit(4.6 * scale), 2) + z * z),
        "saddle": x * y - z * F.lit(0.5) - F.lit(0.7),
    }[kind]
    return all_vertices(spark, spec).withColumn("v", f), spec
