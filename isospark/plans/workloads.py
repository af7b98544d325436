"""Queries of the methods, baselines and measures on the stand-in fields, with their DuckDB twins."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import blocks, compact_index, measures, mesh, raster, spanspace, stab, steps, stripe, two_list_tree
from ..operators.cases import cube_cases
from ..sources import datasets as D
from . import fields as S
from . import mesh_sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

#: Isovalues of each field: low, middle and high, on and between endpoints.
LAMS = {
    "order_qty": [2, 8, 25, 43, 49],
    "order_date": [63, 385, 1247, 2110, 2438],
    "order_price": [351366, 1691598, 5267917, 8901059, 10239990],
    "vec_block": [-0.368, -0.288, -0.034, 0.293, 0.365],
    "event_user_day": [172, 1125, 3481, 8063, 16858],
    "ship_cube": list(range(10, 211, 20)),
    "text_bytes": [40, 97, 110, 130],
    "doc_len": [200, 1000, 5000, 20000],
    "conv_len": [50, 200, 1000],
    "nation_bal": [0, 500000, 950000],
}
INDEXED = ["order_qty", "order_date", "order_price", "vec_block", "ship_cube"]
SCALAR_BYTES = {"order_qty": 1, "order_date": 2, "order_price": 4, "vec_block": 4, "ship_cube": 1}


def register(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def kept(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return D.kept(D.INTERVALS[name](spark, sf))


def lam_table(spark: SparkSession, values) -> DataFrame:
    return spark.range(1).select(F.explode(F.array(*[F.lit(v) for v in values])).alias("lam"))


def stacked(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def union_sql(parts: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)


# Regime and sizes

for _name in [*INDEXED, "event_user_day", "event_cube"]:
    register(f"regime_{_name}", f"WITH {S.iv(_name)} SELECT count(*) AS n_metacells, (SELECT count(*) FROM (SELECT DISTINCT vmin, vmax FROM iv)) AS n_intervals, (SELECT count(*) FROM (SELECT DISTINCT unnest([vmin, vmax]) FROM iv)) AS n_endpoints, count(DISTINCT vmax) AS n_vmax FROM iv")(
        lambda spark, sf, n=_name: spanspace.regime(kept(spark, sf, n))
    )


def _size_sql(n: str) -> str:
    s = SCALAR_BYTES[n]
    return f"WITH {S.index(n)} SELECT '{n}' AS dataset, (SELECT count(*) FROM (SELECT DISTINCT vmin, vmax FROM iv)) AS n_intervals, count(*) AS n_bricks, 2 * (SELECT count(*) FROM (SELECT DISTINCT vmin, vmax FROM iv)) * {2 * s + 4} AS standard_bytes, count(*) * {2 * s + 4} AS compact_bytes FROM b"


@register("index_size_table", union_sql([_size_sql(n) for n in INDEXED]))
def index_size_table(spark: SparkSession, sf: str) -> DataFrame:
    """Standard tree on distinct intervals against the compact index, by bytes of their entries."""
    out = []
    for n in INDEXED:
        iv, s = kept(spark, sf, n), SCALAR_BYTES[n]
        bricks = compact_index.build_compact_index(iv).bricks.agg(F.count(F.lit(1)).alias("n_bricks"))
        pairs = iv.select("vmin", "vmax").distinct().agg(F.count(F.lit(1)).alias("n_intervals"))
        row = pairs.join(bricks).select(F.lit(n).alias("dataset"), "n_intervals", "n_bricks")
        out.append(row.withColumn("standard_bytes", F.col("n_intervals") * two_list_tree.two_list_bytes(1, s)).withColumn("compact_bytes", F.col("n_bricks") * compact_index.index_bytes(1, s)))
    return stacked(out)


@register("span_histogram_order_qty", f"WITH {S.iv('order_qty')} SELECT vmin, vmax, count(*) AS cnt FROM iv GROUP BY vmin, vmax")
def span_histogram(spark: SparkSession, sf: str) -> DataFrame:
    return spanspace.span_histogram(kept(spark, sf, "order_qty"))


# Index relations

for _name in INDEXED:
    register(f"compact_bricks_{_name}", f"WITH {S.index(_name)} SELECT node, level, vmax, min_vmin, start_pos, n_mc FROM b")(
        lambda spark, sf, n=_name: compact_index.build_compact_index(kept(spark, sf, n)).bricks.select("node", "level", "vmax", "min_vmin", "start_pos", "n_mc")
    )
    register(f"compact_nodes_{_name}", f"WITH {S.index(_name)} SELECT node, max(level) AS level, max(v) AS split, count(*) AS n_bricks FROM b JOIN e ON e.rank = b.node GROUP BY node")(
        lambda spark, sf, n=_name: compact_index.build_compact_index(kept(spark, sf, n)).nodes.select("node", "level", "split", "n_bricks")
    )
    register(f"bricks_per_level_{_name}", f"WITH {S.index(_name)} SELECT level, count(*) AS bricks, count(DISTINCT node) AS nodes FROM b GROUP BY level")(
        lambda spark, sf, n=_name: compact_index.size_report(compact_index.build_compact_index(kept(spark, sf, n)))
    )


@register("placed_order_date", f"WITH {S.index('order_date')} SELECT mc_id, level, node, pos FROM p")
def placed(spark: SparkSession, sf: str) -> DataFrame:
    return compact_index.build_compact_index(kept(spark, sf, "order_date")).placed.select("mc_id", "level", "node", "pos")


@register("two_list_left_order_qty", f"WITH {S.index('order_qty')} SELECT node, row_number() OVER (PARTITION BY node ORDER BY vmin, vmax, mc_id) - 1 AS place, vmin, mc_id FROM p")
def two_list_left(spark: SparkSession, sf: str) -> DataFrame:
    return two_list_tree.build_two_list_tree(compact_index.build_compact_index(kept(spark, sf, "order_qty"))).left.select("node", "place", "vmin", "mc_id")


@register("two_list_right_order_qty", f"WITH {S.index('order_qty')} SELECT node, row_number() OVER (PARTITION BY node ORDER BY vmax DESC, vmin, mc_id) - 1 AS place, vmax, mc_id FROM p")
def two_list_right(spark: SparkSession, sf: str) -> DataFrame:
    return two_list_tree.build_two_list_tree(compact_index.build_compact_index(kept(spark, sf, "order_qty"))).right.select("node", "place", "vmax", "mc_id")


# Lookup: the index, its variants and the baselines give what brute force gives


def _active_sql(n: str, strict: bool = False) -> str:
    test = "vmin < lam AND vmax >= lam" if strict else "vmin <= lam AND vmax >= lam"
    return f"WITH {S.iv(n)}, {S.lams(LAMS[n])} SELECT CAST(lam AS {'DOUBLE' if n == 'vec_block' else 'BIGINT'}) AS lam, mc_id FROM iv JOIN l ON {test}"


def _each(n: str, find: Callable[[object], DataFrame]) -> DataFrame:
    kind = "double" if n == "vec_block" else "long"
    return stacked([find(v).select(F.lit(v).cast(kind).alias("lam"), "mc_id") for v in LAMS[n]])


def _by_index(spark: SparkSession, sf: str, n: str, **how) -> DataFrame:
    ix = compact_index.build_compact_index(kept(spark, sf, n), **how)
    return _each(n, lambda v: stab.active_metacells(ix, v))


def _by_scan(spark: SparkSession, sf: str, n: str) -> DataFrame:
    kind = "double" if n == "vec_block" else "long"
    return spanspace.active_each(kept(spark, sf, n), LAMS[n]).select(F.col("lam").cast(kind).alias("lam"), "mc_id")


for _name in INDEXED:
    register(f"active_index_{_name}", _active_sql(_name))(lambda spark, sf, n=_name: _by_index(spark, sf, n))
    register(f"active_scan_{_name}", _active_sql(_name))(lambda spark, sf, n=_name: _by_scan(spark, sf, n))
for _name in ("order_qty", "order_date", "vec_block"):

    def _two_list(spark: SparkSession, sf: str, n: str = _name) -> DataFrame:
        tree = two_list_tree.build_two_list_tree(compact_index.build_compact_index(kept(spark, sf, n)))
        return _each(n, lambda v: two_list_tree.stab_two_list(tree, v))

    register(f"active_two_list_{_name}", _active_sql(_name))(_two_list)
register("active_median_order_qty", _active_sql("order_qty"))(lambda spark, sf: _by_index(spark, sf, "order_qty", variant="median"))
register("active_multiset_median_order_qty", _active_sql("order_qty"))(lambda spark, sf: _by_index(spark, sf, "order_qty", variant="median", median_of="multiset"))
register("active_truncated_order_price", _active_sql("order_price"))(lambda spark, sf: _by_index(spark, sf, "order_price", variant="truncated", tree_height=5))
register("active_centred_order_date", _active_sql("order_date"))(lambda spark, sf: _by_index(spark, sf, "order_date", centre=True))


@register(
    "strict_vs_closed",
    f"WITH {S.iv('order_qty')}, {S.lams(LAMS['order_qty'])} SELECT CAST(lam AS BIGINT) AS lam, count(*) AS closed, count(*) FILTER (vmin < lam) AS strict FROM iv JOIN l ON vmin <= lam AND vmax >= lam GROUP BY lam",
)
def strict_vs_closed(spark: SparkSession, sf: str) -> DataFrame:
    hit = spanspace.active_for(kept(spark, sf, "order_qty"), lam_table(spark, LAMS["order_qty"]))
    return hit.groupBy(F.col("lam").cast("long").alias("lam")).agg(F.count(F.lit(1)).alias("closed"), F.count(F.when(F.col("vmin") < F.col("lam"), 1)).alias("strict"))


_PATH = "((q >> (level + 1)) << (level + 1)) + (1 << level)"
_QS = "qs AS (SELECT lam, (SELECT count(*) FROM e WHERE v <= lam) AS q FROM l)"
_HIT = f"r AS (SELECT lam, b.*, node <= q AS one FROM b, qs WHERE node = {_PATH} AND CASE WHEN node <= q THEN vmax >= lam ELSE min_vmin <= lam END)"


@register(
    "runs_case1_case2_order_date",
    f"WITH {S.index('order_date')}, {S.lams(LAMS['order_date'])}, {_QS}, {_HIT} SELECT CAST(lam AS BIGINT) AS lam, CASE WHEN one THEN 1 ELSE 2 END AS case_no, count(DISTINCT CASE WHEN one THEN node ELSE start_pos END) AS runs, CAST(sum(n_mc) AS BIGINT) AS rows FROM r GROUP BY lam, one",
)
def runs_by_case(spark: SparkSession, sf: str) -> DataFrame:
    ix = compact_index.build_compact_index(kept(spark, sf, "order_date"))
    out = [stab.plan_runs(ix, v).groupBy("case_no").agg(F.count(F.lit(1)).alias("runs"), F.sum("n_mc").alias("rows")).withColumn("lam", F.lit(v).cast("long")) for v in LAMS["order_date"]]
    return stacked(out)


def _read_sql(n: str) -> str:
    return f"""WITH {S.index(n)}, {S.lams(LAMS[n])}, {_QS}, {_HIT},
k AS (SELECT lam, node, vmax, count(*) AS k FROM p JOIN l ON vmin <= lam GROUP BY ALL),
runs AS (SELECT lam, min(start_pos) AS start_pos, CAST(sum(n_mc) AS BIGINT) AS n_mc FROM r WHERE one GROUP BY lam, node
  UNION ALL SELECT r.lam, start_pos, least(k + 1, n_mc) FROM r JOIN k ON r.lam = k.lam AND r.node = k.node AND r.vmax = k.vmax WHERE NOT one)"""


COST = ["order_qty", "order_date", "order_price"]
_RECORD = {"order_qty": 734, "order_date": 1464, "order_price": 2924}


def _io_sql(n: str) -> str:
    r = _RECORD[n]
    return f"""{_read_sql(n)} SELECT '{n}' AS dataset, CAST(lam AS BIGINT) AS lam, (SELECT count(DISTINCT bl) FROM (SELECT unnest(range(start_pos * {r} // 8192, ((start_pos + n_mc) * {r} - 1) // 8192 + 1)) AS bl FROM runs WHERE runs.lam = l.lam)) AS index_blocks,
CAST(ceil((SELECT count(*) FROM iv) * {r} / 8192.0) AS BIGINT) AS scan_blocks FROM l"""


@register("io_blocks_index_vs_scan", union_sql([_io_sql(n) for n in COST]))
def io_blocks_index_vs_scan(spark: SparkSession, sf: str) -> DataFrame:
    out = []
    for n in COST:
        ix = compact_index.build_compact_index(kept(spark, sf, n))
        model = measures.IoModel(8192, _RECORD[n])
        scan = model.scan_blocks(ix.placed.count())
        for v in LAMS[n]:
            out.append(measures.io_blocks(measures.read_runs(ix, v), model).select(F.lit(n).alias("dataset"), F.lit(v).cast("long").alias("lam"), F.col("blocks").alias("index_blocks"), F.lit(scan).cast("long").alias("scan_blocks")))
    return stacked(out)


def _amplification_sql(n: str) -> str:
    return f"{_read_sql(n)} SELECT '{n}' AS dataset, CAST(lam AS BIGINT) AS lam, (SELECT count(*) FROM runs WHERE runs.lam = l.lam) AS runs, CAST((SELECT coalesce(sum(n_mc), 0) FROM runs WHERE runs.lam = l.lam) AS BIGINT) AS rows_read, (SELECT count(*) FROM iv WHERE vmin <= lam AND vmax >= lam) AS rows_active FROM l"


@register("read_amplification", union_sql([_amplification_sql(n) for n in COST]))
def read_amplification(spark: SparkSession, sf: str) -> DataFrame:
    out = []
    for n in COST:
        ix = compact_index.build_compact_index(kept(spark, sf, n))
        out += [measures.fetch_report(ix, v).select(F.lit(n).alias("dataset"), F.lit(v).cast("long").alias("lam"), "runs", "rows_read", "rows_active") for v in LAMS[n]]
    return stacked(out)


@register("active_many_isovalues", f"WITH {S.iv('ship_cube')}, {S.lams(LAMS['ship_cube'])} SELECT lam, mc_id FROM iv JOIN l ON vmin <= lam AND vmax >= lam")
def active_many(spark: SparkSession, sf: str) -> DataFrame:
    return spanspace.active_for(kept(spark, sf, "ship_cube"), lam_table(spark, LAMS["ship_cube"])).select("lam", "mc_id")


@register("active_curve_order_qty", f"WITH {S.iv('order_qty')} SELECT v AS lam, (SELECT count(*) FROM iv WHERE vmin <= v AND vmax >= v) AS active FROM (SELECT DISTINCT unnest([vmin, vmax]) AS v FROM iv)")
def active_curve(spark: SparkSession, sf: str) -> DataFrame:
    return spanspace.active_curve(kept(spark, sf, "order_qty"))


@register("active_band_order_date", f"WITH {S.iv('order_date')} SELECT mc_id, vmin, vmax FROM iv WHERE vmin <= 120 AND vmax >= 63")
def active_band(spark: SparkSession, sf: str) -> DataFrame:
    return spanspace.active_band(kept(spark, sf, "order_date"), 63, 120).select("mc_id", "vmin", "vmax")


# Striping and balance

for _p in (3, 16):
    register(f"stripe_order_qty_p{_p}", f"WITH {S.iv('order_qty')} SELECT mc_id, set_id, pos, disk FROM ({S.stripe(_p)})")(
        lambda spark, sf, p=_p: stripe.stripe(kept(spark, sf, "order_qty"), p).select("mc_id", "set_id", "pos", "disk")
    )


@register("stripe_p3_n32", f"WITH {S.iv('order_qty')}, few AS (SELECT * FROM iv ORDER BY mc_id LIMIT 32) SELECT mc_id, vmin, vmax, set_id, pos, disk FROM ({S.stripe(3, 'few')})")
def stripe_small(spark: SparkSession, sf: str) -> DataFrame:
    """The drawn size: 32 blocks on three disks, hence three sets. Taking the first 32 is the feature."""
    few = kept(spark, sf, "order_qty").orderBy("mc_id").limit(32)
    return stripe.stripe(few, 3).select("mc_id", "vmin", "vmax", "set_id", "pos", "disk")


@register("stripe_sizes", f"WITH {S.iv('order_date')} SELECT disk, count(*) AS n FROM ({S.stripe(16)}) GROUP BY disk")
def stripe_sizes(spark: SparkSession, sf: str) -> DataFrame:
    return stripe.stripe(kept(spark, sf, "order_date"), 16).groupBy("disk").agg(F.count(F.lit(1)).alias("n"))


BALANCE = {"balance_one_byte": ["order_qty", "ship_cube"], "balance_two_byte": ["order_date"], "balance_four_byte": ["order_price", "vec_block"]}


def _balance_sql(n: str) -> str:
    bound = "round(2 * sqrt((SELECT count(*) FROM iv) / 16), 4)"
    return f"WITH {S.iv(n)}, {S.lams(LAMS[n])} SELECT '{n}' AS dataset, CAST(lam AS DOUBLE) AS lam, active, avg, max_diff, {bound} AS bound FROM ({S.balance(S.stripe(16), 16)})"


def _balance(spark: SparkSession, sf: str, names: list[str]) -> DataFrame:
    out = []
    for n in names:
        striped = stripe.stripe(kept(spark, sf, n), 16)
        bound = round(stripe.balance_bound(striped.count(), 16), 4)
        out.append(stripe.balance(striped, lam_table(spark, LAMS[n]), 16).select(F.lit(n).alias("dataset"), F.col("lam").cast("double").alias("lam"), "active", "avg", "max_diff", F.lit(bound).alias("bound")))
    return stacked(out)


for _key, _names in BALANCE.items():
    register(_key, union_sql([_balance_sql(n) for n in _names]))(lambda spark, sf, names=_names: _balance(spark, sf, names))

_ORDERS = {"vmax": "vmax DESC, vmin, mc_id", "vmin": "vmin, vmax DESC, mc_id", "id": "mc_id"}


def _ablation_sql() -> str:
    n = "(SELECT count(*) FROM iv)"
    made = {k: f"SELECT *, (row_number() OVER (ORDER BY {o}) - 1) % 16 AS disk FROM iv" for k, o in _ORDERS.items()}
    made["slab"] = f"SELECT *, (row_number() OVER (ORDER BY mc_id) - 1) * 16 // {n} AS disk FROM iv"
    made["two_sort"] = S.stripe(16)
    return f"WITH {S.iv('order_qty')}, {S.lams(range(1, 51))} " + union_sql([f"SELECT '{k}' AS how, CAST(lam AS BIGINT) AS lam, active, max_diff FROM ({S.balance(q, 16)})" for k, q in made.items()])


@register("balance_ablation", _ablation_sql())
def balance_ablation(spark: SparkSession, sf: str) -> DataFrame:
    iv, lams = kept(spark, sf, "order_qty"), lam_table(spark, range(1, 51))
    return stacked([stripe.balance(stripe.stripe(iv, 16, how), lams, 16).select(F.lit(how).alias("how"), F.col("lam").cast("long").alias("lam"), "active", "max_diff") for how in ("two_sort", "vmax", "vmin", "id", "slab")])


@register("balance_hash", f"WITH {S.iv('order_qty')}, {S.lams(range(1, 51))} SELECT CAST(lam AS INTEGER) AS lam, active, avg, max_diff FROM ({S.balance('SELECT *, CAST(CAST((' + chr(39) + '0x' + chr(39) + ' || substr(md5(CAST(mc_id AS VARCHAR)), 1, 8)) AS BIGINT) % 16 AS INTEGER) AS disk FROM iv', 16)})")
def balance_hash(spark: SparkSession, sf: str) -> DataFrame:
    """The hash placement alone: digits of a digest that every engine has."""
    return stripe.balance(stripe.stripe(kept(spark, sf, "order_qty"), 16, "hash"), lam_table(spark, range(1, 51)), 16)


def _local_sql(n: str) -> str:
    source = f"raw AS (SELECT * FROM ({S.IV[n]}) WHERE vmin < vmax), iv AS (SELECT mc_id, vmin, vmax, disk FROM ({S.stripe(16, 'raw')}))"
    return f"WITH {S.index(n, 'disk', source)} SELECT '{n}' AS dataset, disk, count(*) AS n_bricks, CAST(sum(n_mc) AS BIGINT) AS n_mc FROM b GROUP BY disk"


@register("local_index_sizes_p16", union_sql([_local_sql(n) for n in ("order_qty", "order_date")]))
def local_index_sizes(spark: SparkSession, sf: str) -> DataFrame:
    out = []
    for n in ("order_qty", "order_date"):
        ix = steps.build_local_indexes(stripe.stripe(kept(spark, sf, n), 16))
        out.append(ix.bricks.groupBy("disk").agg(F.count(F.lit(1)).alias("n_bricks"), F.sum("n_mc").alias("n_mc")).select(F.lit(n).alias("dataset"), "disk", "n_bricks", "n_mc"))
    return stacked(out)


# Volumes, metacells, cells, triangles

register("ship_cube_volume", S.SHIP_CUBE_SQL)(D.ship_cube)
for _spec, _side in ((D.SHIP_CUBE, 4), (D.SHIP_CUBE_8, 8)):
    register(f"ship_cube_metacells_side{_side}", S.blocks_sql(S.SHIP_CUBE_SQL, _spec))(
        lambda spark, sf, spec=_spec: D.ship_metacells(spark, sf, spec).select("mc_id", "vmin", "vmax", (F.col("lx") * F.col("ly") * F.col("lz")).cast("long").alias("vertices"))
    )


@register("metacell_record_bytes", f"SELECT mc_id, CAST(4 + vertices + 1 AS BIGINT) AS record_bytes FROM ({S.blocks_sql(S.SHIP_CUBE_SQL, D.SHIP_CUBE_8)})")
def metacell_record_bytes(spark: SparkSession, sf: str) -> DataFrame:
    r = blocks.encode_records(D.ship_metacells(spark, sf, D.SHIP_CUBE_8), 1)
    return r.select("mc_id", F.octet_length("record").cast("long").alias("record_bytes"))


_SHIP_LAMS = LAMS["ship_cube"]
_CELLS = f"WITH c AS ({S.cells(S.SHIP_CUBE_SQL)}), {S.lams(_SHIP_LAMS)}, k AS (SELECT lam, x, y, z, {S.CASE} AS case_no FROM c, l)"
_SIZES = mesh_sql.SIZES


def ship_active(spark: SparkSession, sf: str, lam) -> DataFrame:
    """Active metacells with their values, at one isovalue."""
    return spanspace.active(D.ship_metacells(spark, sf), lam, strict=True)


@register("active_cells_ship_cube", f"{_CELLS} SELECT lam, x, y, z, case_no FROM k WHERE case_no NOT IN (0, 255)")
def active_cells(spark: SparkSession, sf: str) -> DataFrame:
    from ..shared import materialise

    mc = materialise(D.ship_metacells(spark, sf), "ship")
    return stacked([mesh.active_cells(spanspace.active(mc, v, True), D.SHIP_CUBE, v).select(F.lit(v).alias("lam"), "x", "y", "z", F.col("case").alias("case_no")) for v in _SHIP_LAMS])


@register("triangles_ship_cube", f"{_CELLS} SELECT lam, count(*) AS active_cells, CAST(sum({_SIZES}[case_no + 1]) AS BIGINT) AS triangles FROM k WHERE case_no NOT IN (0, 255) GROUP BY lam")
def triangles(spark: SparkSession, sf: str) -> DataFrame:
    return mesh.triangle_counts(spanspace.active_each(D.ship_metacells(spark, sf), _SHIP_LAMS, True), D.SHIP_CUBE)


_VEC = "SELECT vec_id AS step, i % 4 AS x, (i // 4) % 4 AS y, i // 16 AS z, CAST(embedding[i + 1] AS DOUBLE) AS v FROM (SELECT vec_id, embedding, unnest(range(64)) AS i FROM embeddings)"


@register("triangles_vec_block", f"WITH c AS ({S.cells(_VEC, 'step')}), {S.lams(LAMS['vec_block'])}, k AS (SELECT lam, {S.CASE} AS case_no FROM c, l) SELECT CAST(lam AS DOUBLE) AS lam, count(*) AS active_cells, CAST(sum({_SIZES}[case_no + 1]) AS BIGINT) AS triangles FROM k WHERE case_no NOT IN (0, 255) GROUP BY lam")
def triangles_vec(spark: SparkSession, sf: str) -> DataFrame:
    mc = D.vec_metacells(spark, sf)
    return stacked([mesh.triangle_count(spanspace.active(mc, v, True), D.VEC_BLOCK, v).select(F.lit(v).alias("lam"), "active_cells", "triangles") for v in LAMS["vec_block"]])


def _points_sql(lam: int) -> str:
    lead = lambda part, axis: f"lead(v) OVER (PARTITION BY {part} ORDER BY {axis})"
    parts = []
    for axis, part, step in (("x", "y, z", 1), ("y", "x, z", 65), ("z", "x, y", 65 * 33)):
        t = f"({lam}.0 - v) / (w - v)"
        xyz = ", ".join(f"round({a} + {t}, 6) AS {a}" if a == axis else f"CAST({a} AS DOUBLE) AS {a}" for a in "xyz")
        parts.append(f"SELECT CAST(x + 65 * (y + 33 * z) AS BIGINT) AS a, CAST(x + 65 * (y + 33 * z) + {step} AS BIGINT) AS b, {xyz} FROM (SELECT x, y, z, v, {lead(part, axis)} AS w FROM vol) WHERE w IS NOT NULL AND (v >= {lam}) <> (w >= {lam})")
    return f"WITH vol AS ({S.SHIP_CUBE_SQL}) " + union_sql(parts)


@register("mesh_vertices_ship_cube", _points_sql(90))
def mesh_vertices(spark: SparkSession, sf: str) -> DataFrame:
    """Points of the mesh at 90: every grid edge with ends on both sides, once."""
    m = mesh.triangulate(ship_active(spark, sf, 90), D.SHIP_CUBE, 90)
    return mesh.weld(m).select("a", "b", *[F.round(c, 6).alias(c) for c in "xyz"])


@register("mesh_arrow_ship_cube", _points_sql(90))
def mesh_arrow(spark: SparkSession, sf: str) -> DataFrame:
    m = mesh.triangulate(ship_active(spark, sf, 90), D.SHIP_CUBE, 90, engine="arrow")
    return mesh.weld(m).select("a", "b", *[F.round(c, 6).alias(c) for c in "xyz"])


@register("mesh_measures_sphere", mesh_sql.measures(S.SHIP_DEPTH_SQL, D.SHIP_DEPTH, "0.25::DOUBLE"))
def mesh_measures(spark: SparkSession, sf: str) -> DataFrame:
    """Area, volume and counts of a closed surface around the depths of lines; on the given tables it is like a sphere (Euler number 2)."""
    from ..shared import materialise

    mc = materialise(spanspace.active(blocks.cut_metacells(D.ship_depth(spark, sf), D.SHIP_DEPTH), 0.25, True), "depth")
    m = mesh.mesh_measures(mesh.triangulate(mc, D.SHIP_DEPTH, 0.25))
    return m.withColumns({c: F.round(c, 6) for c in ("area", "volume")})


_TETS = [2.5, 25.5, 48.5]
_LINES = f"SELECT l_orderkey, CAST(l_quantity AS DOUBLE) AS v0, lead(l_quantity) OVER w AS v1, lead(l_quantity, 2) OVER w AS v2, lead(l_quantity, 3) OVER w AS v3 FROM lineitem WINDOW w AS (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity)"


@register("tets_line_tets", f"WITH c AS (SELECT * FROM ({_LINES}) WHERE v3 IS NOT NULL), {S.lams(_TETS)}, k AS (SELECT lam, CAST(v0 >= lam AS INTEGER) + CAST(v1 >= lam AS INTEGER) + CAST(v2 >= lam AS INTEGER) + CAST(v3 >= lam AS INTEGER) AS n FROM c, l) SELECT CAST(lam AS DOUBLE) AS lam, count(*) AS active_cells, CAST(sum(CASE WHEN n = 2 THEN 2 ELSE 1 END) AS BIGINT) AS triangles FROM k WHERE n BETWEEN 1 AND 3 GROUP BY lam")
def tets(spark: SparkSession, sf: str) -> DataFrame:
    clusters = D.line_clusters(spark, sf)
    return stacked([mesh.tet_triangle_count(mesh.tet_cells(spanspace.active(clusters, v, True)), v).select(F.lit(v).alias("lam"), "active_cells", "triangles") for v in _TETS])


@register("tets_blocks", f"WITH c AS (SELECT CAST(l_orderkey // 8 AS BIGINT) AS mc_id, least(v0, v1, v2, v3) AS lo, greatest(v0, v1, v2, v3) AS hi FROM ({_LINES}) WHERE v3 IS NOT NULL) SELECT mc_id, min(lo) AS vmin, max(hi) AS vmax, count(*) AS n_cells FROM c GROUP BY mc_id")
def tets_blocks(spark: SparkSession, sf: str) -> DataFrame:
    return D.line_clusters(spark, sf).select("mc_id", "vmin", "vmax", F.size("cells").cast("long").alias("n_cells"))


# Rendering

CAMERA = raster.Camera(0.0, 64.0, 0.0, 32.0, 128, 64)


def ship_mesh(spark: SparkSession, sf: str, lam: int, p: int) -> DataFrame:
    """Mesh with a disk for every triangle: blocks dealt by striping, then triangulated where they lie."""
    from ..shared import materialise

    mc = materialise(blocks.drop_constant(D.ship_metacells(spark, sf)), "ship")
    disks = stripe.stripe(mc.select("mc_id", "vmin", "vmax"), p).select("mc_id", "disk")
    return mesh.triangulate(spanspace.active(mc, lam, True).join(disks, "mc_id"), D.SHIP_CUBE, lam)


_MESH = f"WITH RECURSIVE {S.iv('ship_cube')}, {mesh_sql.mesh(S.SHIP_CUBE_SQL, D.SHIP_CUBE, '90.0')}"
_ONE_FRAME = f"{_MESH}, {mesh_sql.frame(CAMERA, 'px, py')}"
_DISK_FRAMES = f"{_MESH}, dealt AS (SELECT mc_id, disk FROM ({S.stripe(4)})), {mesh_sql.frame(CAMERA, 'disk, px, py', join='JOIN dealt USING (mc_id)')}"
_TILES = f"{_MESH}, {mesh_sql.frame(CAMERA, 'tile, px, py', extra=', (py // 32) * 2 + px // 64 AS tile')}"

register("depth_frame_ship_cube", _DISK_FRAMES)(lambda spark, sf: raster.render(ship_mesh(spark, sf, 90, 4), CAMERA))
register("composite_p1", _ONE_FRAME)(lambda spark, sf: raster.composite(raster.render(ship_mesh(spark, sf, 90, 1), CAMERA)))
register("composite_p4", _ONE_FRAME)(lambda spark, sf: raster.composite(raster.render(ship_mesh(spark, sf, 90, 4), CAMERA)))
register("tiles_2x2", _TILES)(lambda spark, sf: raster.tile_frames(raster.render(ship_mesh(spark, sf, 90, 4), CAMERA), CAMERA))
register("composite_tree_fanin2", _ONE_FRAME)(lambda spark, sf: raster.composite_tree(raster.render(ship_mesh(spark, sf, 90, 4), CAMERA), 4, 2))

_BLOCK_TRIS = f"""WITH c AS ({S.cells(S.SHIP_CUBE_SQL)}), l(lam) AS (VALUES (70)), k AS (SELECT (x // 4) + 16 * ((y // 4) + 8 * (z // 4)) AS mc_id, {S.CASE} AS case_no FROM c, l),
t AS (SELECT mc_id, CAST(sum({_SIZES}[case_no + 1]) AS BIGINT) AS triangles FROM k WHERE case_no NOT IN (0, 255) GROUP BY mc_id), {S.iv('ship_cube')}"""


@register("work_per_disk_p", f"{_BLOCK_TRIS} " + union_sql([f"SELECT {p} AS p, disk, count(*) FILTER (vmin < 70 AND vmax >= 70) AS active, CAST(coalesce(sum(triangles), 0) AS BIGINT) AS triangles FROM ({S.stripe(p)}) LEFT JOIN t USING (mc_id) GROUP BY disk" for p in (1, 2, 4, 8, 16)]))
def work_per_disk(spark: SparkSession, sf: str) -> DataFrame:
    """Active blocks and triangles on each of p disks: what speedup can be had."""
    from ..shared import materialise

    mc = materialise(blocks.drop_constant(D.ship_metacells(spark, sf)), "ship")
    sizes = F.array(*[F.lit(len(t)) for t in cube_cases()])
    tris = mesh.active_cells(spanspace.active(mc, 70, True), D.SHIP_CUBE, 70).groupBy("mc_id").agg(F.sum(F.get(sizes, F.col("case"))).alias("t"))
    tris = materialise(tris, "tris")
    out = []
    for p in (1, 2, 4, 8, 16):
        d = stripe.stripe(mc.select("mc_id", "vmin", "vmax"), p).join(tris, "mc_id", "left")
        out.append(d.groupBy("disk").agg(F.count(F.when((F.col("vmin") < 70) & (F.col("vmax") >= 70), 1)).alias("active"), F.coalesce(F.sum("t"), F.lit(0)).cast("long").alias("triangles")).select(F.lit(p).alias("p"), "disk", "active", "triangles"))
    return stacked(out)


# Steps

_EUD = S.index("event_user_day", "step")


@register("step_regime_events", f"WITH {S.iv('event_user_day')} SELECT step, count(*) AS n_metacells, count(DISTINCT (vmin, vmax)) AS n_intervals, count(DISTINCT vmax) AS n_vmax FROM iv GROUP BY step")
def step_regime(spark: SparkSession, sf: str) -> DataFrame:
    return kept(spark, sf, "event_user_day").groupBy("step").agg(F.count(F.lit(1)).alias("n_metacells"), F.count_distinct("vmin", "vmax").alias("n_intervals"), F.count_distinct("vmax").alias("n_vmax"))


@register("step_index_size", f"WITH {_EUD} SELECT step, count(*) AS n_bricks, count(*) * 12 AS index_bytes FROM b GROUP BY step")
def step_index_size(spark: SparkSession, sf: str) -> DataFrame:
    ix = steps.build_step_indexes(kept(spark, sf, "event_user_day"))
    return ix.bricks.groupBy("step").agg(F.count(F.lit(1)).alias("n_bricks")).withColumn("index_bytes", F.col("n_bricks") * compact_index.index_bytes(1, 4))


@register("step_active_lam", f"WITH {S.iv('event_user_day')} SELECT step, mc_id, vmin, vmax FROM iv WHERE step IN (3, 17) AND vmin <= 3481 AND vmax >= 3481")
def step_active(spark: SparkSession, sf: str) -> DataFrame:
    ix = steps.build_step_indexes(kept(spark, sf, "event_user_day"))
    return stacked([steps.active_at(ix, s, 3481).select("step", "mc_id", "vmin", "vmax") for s in (3, 17)])


@register("step_explore", f"WITH {S.iv('event_user_day')}, {S.lams(LAMS['event_user_day'])} SELECT step, CAST(lam AS BIGINT) AS lam, count(*) AS active FROM iv JOIN l ON vmin <= lam AND vmax >= lam GROUP BY step, lam")
def step_explore(spark: SparkSession, sf: str) -> DataFrame:
    return steps.explore(kept(spark, sf, "event_user_day"), range(30), lam_table(spark, LAMS["event_user_day"])).withColumn("lam", F.col("lam").cast("long"))


_SWEEP = f"WITH vol AS ({S.EVENT_CUBE_SQL}), c AS ({S.cells('vol', 'step')}), l(lam) AS (VALUES (5)), k AS (SELECT step, {S.CASE} AS case_no FROM c, l), {S.iv('event_cube')}"


@register("step_sweep_16", f"{_SWEEP} SELECT step, active, triangles FROM (SELECT step, count(*) AS active FROM iv WHERE vmin < 5 AND vmax >= 5 AND step BETWEEN 10 AND 25 GROUP BY step) JOIN (SELECT step, CAST(sum({_SIZES}[case_no + 1]) AS BIGINT) AS triangles FROM k WHERE case_no NOT IN (0, 255) GROUP BY step) USING (step)")
def step_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """16 consecutive days at one isovalue: active blocks and triangles."""
    mc = spanspace.active(D.event_metacells(spark, sf).where("step between 10 and 25"), 5, True)
    sizes = F.array(*[F.lit(len(t)) for t in cube_cases()])
    tris = mesh.active_cells(mc, D.EVENT_CUBE, 5).groupBy("step").agg(F.sum(F.get(sizes, F.col("case"))).cast("long").alias("triangles"))
    return mc.groupBy("step").agg(F.count(F.lit(1)).alias("active")).join(tris, "step")


# Shares, exponents, rough fields

_ALL = ["order_qty", "order_date", "order_price", "vec_block", "event_user_day", "ship_cube", "event_cube", "text_bytes", "doc_len", "conv_len", "nation_bal"]


@register("constant_share", union_sql([f"SELECT '{n}' AS dataset, count(*) FILTER (vmin < vmax) AS kept, count(*) FILTER (vmin = vmax) AS dropped FROM ({S.IV[n]})" for n in _ALL]))
def constant_share(spark: SparkSession, sf: str) -> DataFrame:
    return stacked([blocks.constant_share(D.INTERVALS[n](spark, sf)).select(F.lit(n).alias("dataset"), "kept", "dropped") for n in _ALL])


_SIDES = (2, 4, 8, 16)


def _side(side: int) -> blocks.GridSpec:
    return blocks.GridSpec(65, 33, 33, side)


@register("surface_exponent", "SELECT round(regr_slope(ln(active), ln(n)), 4) AS exponent FROM (" + union_sql([f"SELECT count(*) AS n, count(*) FILTER (vmin <= 70 AND vmax >= 70) AS active FROM ({S.blocks_sql(S.SHIP_CUBE_SQL, _side(s))}) WHERE vmin < vmax" for s in _SIDES]) + ")")
def surface_exponent(spark: SparkSession, sf: str) -> DataFrame:
    rows = [D.kept(D.ship_intervals(spark, sf, _side(s))).agg(F.count(F.lit(1)).alias("n"), F.count(F.when((F.col("vmin") <= 70) & (F.col("vmax") >= 70), 1)).alias("active")) for s in _SIDES]
    return measures.surface_exponent(stacked(rows))


for _name in ("doc_len", "conv_len", "nation_bal"):
    register(f"{_name}_active", f"WITH {S.iv(_name)}, {S.lams(LAMS[_name])} SELECT CAST(lam AS BIGINT) AS lam, mc_id FROM iv JOIN l ON vmin <= lam AND vmax >= lam")(
        lambda spark, sf, n=_name: spanspace.active_for(kept(spark, sf, n), lam_table(spark, LAMS[n])).select(F.col("lam").cast("long").alias("lam"), "mc_id")
    )


@register("text_bytes_intervals", f"WITH {S.iv('text_bytes')}, {S.lams(LAMS['text_bytes'])} SELECT CAST(lam AS BIGINT) AS lam, count(*) AS active FROM iv JOIN l ON vmin <= lam AND vmax >= lam GROUP BY lam")
def text_bytes_intervals(spark: SparkSession, sf: str) -> DataFrame:
    return spanspace.active_for(kept(spark, sf, "text_bytes"), lam_table(spark, LAMS["text_bytes"])).groupBy(F.col("lam").cast("long").alias("lam")).agg(F.count(F.lit(1)).alias("active"))


@register("quantise_order_price", f"WITH {S.iv('order_price')} SELECT mc_id, CAST(floor((vmin - 0) * 255 / CAST(12000000 AS DOUBLE)) AS BIGINT) AS vmin, CAST(ceil((vmax - 0) * 255 / CAST(12000000 AS DOUBLE)) AS BIGINT) AS vmax FROM iv")
def quantise(spark: SparkSession, sf: str) -> DataFrame:
    """Cents on 256 steps: the rescue where nearly every endpoint is distinct."""
    return blocks.quantise(kept(spark, sf, "order_price"), 8, 0, 12_000_000.0).select("mc_id", "vmin", "vmax")


@register("downsample_ship_cube", f"SELECT CAST(x // 4 AS INTEGER) AS x, CAST(y // 4 AS INTEGER) AS y, CAST(z // 4 AS INTEGER) AS z, v FROM ({S.SHIP_CUBE_SQL}) WHERE x % 4 = 0 AND y % 4 = 0 AND z % 4 = 0")
def downsample(spark: SparkSession, sf: str) -> DataFrame:
    return blocks.downsample(D.ship_cube(spark, sf), 4)
