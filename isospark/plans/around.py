"""Queries around the methods: joins, aggregates, windows, sets, strings, SQL and streaming twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import trees
from ..operators import blocks, compact_index, measures, mesh, spanspace, stripe
from ..shared import materialise, running_totals
from ..sources import datasets as D
from ..sources import store
from ..streaming import intervals as streams
from . import fields as S
from .workloads import _CELLS, _SHIP_LAMS, _SIZES, kept, lam_table, register

# Sources and stores


@register("scan_parquet_minmax", f"SELECT {S.cents('min(l_quantity)')} AS qty_min, {S.cents('max(l_quantity)')} AS qty_max, {S.cents('min(l_extendedprice)')} AS price_min, {S.cents('max(l_extendedprice)')} AS price_max, min(l_partkey) AS part_min, max(l_partkey) AS part_max, CAST(min({S.DAYS}) AS BIGINT) AS day_min, CAST(max({S.DAYS}) AS BIGINT) AS day_max, count(*) AS n FROM lineitem")
def scan_minmax(spark: SparkSession, sf: str) -> DataFrame:
    d = D.table(spark, sf, "lineitem").agg(F.min("l_quantity").alias("q0"), F.max("l_quantity").alias("q1"), F.min("l_extendedprice").alias("p0"), F.max("l_extendedprice").alias("p1"), F.min("l_partkey").alias("part_min"), F.max("l_partkey").alias("part_max"), F.min(D.days("l_shipdate")).alias("day_min"), F.max(D.days("l_shipdate")).alias("day_max"), F.count(F.lit(1)).alias("n"))
    return d.select(D.cents("q0").alias("qty_min"), D.cents("q1").alias("qty_max"), D.cents("p0").alias("price_min"), D.cents("p1").alias("price_max"), "part_min", "part_max", "day_min", "day_max", "n")


@register("store_roundtrip", f"WITH {S.index('order_date', 'disk', 'raw AS (SELECT * FROM (' + S.IV['order_date'] + ') WHERE vmin < vmax), iv AS (SELECT mc_id, vmin, vmax, disk FROM (' + S.stripe(4, 'raw') + '))')} SELECT disk, pos, node, mc_id FROM p")
def store_roundtrip(spark: SparkSession, sf: str) -> DataFrame:
    """Local indexes of four disks, written by disk in brick order, and the whole store read back."""
    return _stored(spark, sf).select("disk", "pos", "node", "mc_id")


@register("store_range", f"WITH {S.index('order_date', 'disk', 'raw AS (SELECT * FROM (' + S.IV['order_date'] + ') WHERE vmin < vmax), iv AS (SELECT mc_id, vmin, vmax, disk FROM (' + S.stripe(4, 'raw') + '))')} SELECT disk, pos, node, mc_id FROM p WHERE pos BETWEEN 100 AND 899")
def store_range(spark: SparkSession, sf: str) -> DataFrame:
    """The same store, read with a pushed range of positions."""
    return _stored(spark, sf).where("pos between 100 and 899").select("disk", "pos", "node", "mc_id")


def _stored(spark: SparkSession, sf: str) -> DataFrame:
    from uuid import uuid4

    from ..operators.steps import build_local_indexes
    from ..shared import shared_dir

    ix = build_local_indexes(stripe.stripe(kept(spark, sf, "order_date"), 4))
    path = f"{shared_dir(spark)}/store-{uuid4().hex}"
    store.write_store(ix.placed, path)
    return store.read_store(spark, path)


_BOX = "x BETWEEN 16 AND 48 AND y BETWEEN 8 AND 24 AND z BETWEEN 0 AND 16"


@register("box_subvolume", S.blocks_sql(f"SELECT x - 16 AS x, y - 8 AS y, z, v FROM ({S.SHIP_CUBE_SQL}) WHERE {_BOX}", blocks.GridSpec(33, 17, 17, 4)))
def box_subvolume(spark: SparkSession, sf: str) -> DataFrame:
    box = D.ship_cube(spark, sf).where(_BOX).select((F.col("x") - 16).alias("x"), (F.col("y") - 8).alias("y"), "z", "v")
    return blocks.intervals_only(box, blocks.GridSpec(33, 17, 17, 4)).select("mc_id", "vmin", "vmax", "vertices")


# Joins


@register("active_orders_by_segment", f"WITH {S.iv('order_qty')} SELECT c_mktsegment, count(*) AS n FROM iv JOIN orders ON o_orderkey = mc_id JOIN customer ON c_custkey = o_custkey WHERE vmin <= 8 AND vmax >= 8 GROUP BY c_mktsegment")
def active_orders_by_segment(spark: SparkSession, sf: str) -> DataFrame:
    orders, customer = D.table(spark, sf, "orders"), D.table(spark, sf, "customer")
    hit = spanspace.active(kept(spark, sf, "order_qty"), 8).join(orders, F.col("mc_id") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey"))
    return hit.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@register("overlap_order_date", f"WITH {S.iv('order_date')}, s AS (SELECT vmin AS v, count(*) AS c FROM iv GROUP BY vmin), t AS (SELECT vmax AS v, count(*) AS c FROM iv GROUP BY vmax) SELECT mc_id, CAST((SELECT sum(c) FROM s WHERE v <= vmax) - coalesce((SELECT sum(c) FROM t WHERE v < vmin), 0) - 1 AS BIGINT) AS overlaps FROM iv")
def overlap_counts(spark: SparkSession, sf: str) -> DataFrame:
    """How many other intervals each one overlaps, without listing pairs: begun up to its end less ended before its start."""
    iv = kept(spark, sf, "order_date")
    ends = materialise(spanspace.endpoint_values(iv).withColumnRenamed("v", "lam"), "ends")
    curve = spanspace.active_curve(iv)  # active(v) = begun(v) - ended before v
    begun = iv.groupBy(F.col("vmin").alias("lam")).agg(F.count(F.lit(1)).alias("b"))
    total = running_totals(ends.join(begun, "lam", "left").na.fill(0, ["b"]), [F.col("lam")], {"begun": "b"})
    both = materialise(total.join(curve, "lam").select("lam", "begun", (F.col("begun") - F.col("active")).alias("ended")), "both")
    lo, hi = both.select(F.col("lam").alias("vmin"), "ended"), both.select(F.col("lam").alias("vmax"), "begun")
    return iv.join(lo, "vmin").join(hi, "vmax").select("mc_id", (F.col("begun") - F.col("ended") - 1).alias("overlaps"))


@register("overlap_pairs_doc_len", f"WITH {S.iv('doc_len')} SELECT x.mc_id AS a, y.mc_id AS b FROM iv x JOIN iv y ON x.vmin <= y.vmax AND y.vmin <= x.vmax AND x.mc_id < y.mc_id")
def overlap_pairs(spark: SparkSession, sf: str) -> DataFrame:
    """Pairs of overlapping groups, of a relation whose size is that of languages and sources."""
    iv = kept(spark, sf, "doc_len").select("mc_id", "vmin", "vmax")
    return spanspace.overlapping_pairs(iv, iv, 512).where("a < b")


@register("asof_leaf", f"WITH {S.iv('order_date')}, e AS (SELECT DISTINCT unnest([vmin, vmax]) AS v FROM iv), {S.lams(range(10, 2500, 83))} SELECT CAST(lam AS BIGINT) AS lam, v AS leaf FROM l ASOF JOIN e ON lam >= v")
def asof_leaf(spark: SparkSession, sf: str) -> DataFrame:
    """For each isovalue the largest endpoint at or below it: a range join and a maximum, the list of isovalues being fixed."""
    ends = spanspace.endpoint_values(kept(spark, sf, "order_date"))
    lams = lam_table(spark, list(range(10, 2500, 83))).select(F.col("lam").cast("long").alias("lam"))
    return ends.join(F.broadcast(lams), F.col("v") <= F.col("lam")).groupBy("lam").agg(F.max("v").alias("leaf"))


for _how, _word in (("left_semi", "IN"), ("left_anti", "NOT IN")):
    register(f"{_how[5:]}_active_orders", f"WITH {S.iv('order_qty')} SELECT o_orderkey, o_custkey FROM orders WHERE o_orderkey {_word} (SELECT mc_id FROM iv WHERE vmin <= 2 AND vmax >= 2)")(
        lambda spark, sf, how=_how: D.table(spark, sf, "orders").join(spanspace.active(kept(spark, sf, "order_qty"), 2), F.col("o_orderkey") == F.col("mc_id"), how).select("o_orderkey", "o_custkey")
    )


@register("active_labelled_docs", f"WITH {S.iv('doc_len')} SELECT d.doc_id, d.lang, d.source FROM documents d JOIN labels b ON b.doc_id = d.doc_id AND b.quality = 1 WHERE EXISTS (SELECT 1 FROM iv WHERE iv.lang = d.lang AND iv.source = d.source AND vmin <= 1000 AND vmax >= 1000)")
def active_labelled_docs(spark: SparkSession, sf: str) -> DataFrame:
    hit = spanspace.active(kept(spark, sf, "doc_len"), 1000).select("lang", "source")
    good = D.table(spark, sf, "labels").where("quality = 1").select("doc_id")
    return D.table(spark, sf, "documents").select("doc_id", "lang", "source").join(hit, ["lang", "source"], "left_semi").join(good, "doc_id").select("doc_id", "lang", "source")


register("densify_event_cube", S.EVENT_FULL)(D.event_counts)
register("win_running_cube", S.EVENT_CUBE_SQL)(D.event_cube)


@register("active_change_steps", f"WITH {S.iv('event_user_day')}, a AS (SELECT step, mc_id FROM iv WHERE vmin <= 3481 AND vmax >= 3481) SELECT coalesce(x.mc_id, y.mc_id) AS mc_id, CASE WHEN y.mc_id IS NULL THEN 'left' WHEN x.mc_id IS NULL THEN 'came' ELSE 'both' END AS how FROM (SELECT * FROM a WHERE step = 10) x FULL JOIN (SELECT * FROM a WHERE step = 11) y ON x.mc_id = y.mc_id")
def active_change(spark: SparkSession, sf: str) -> DataFrame:
    a = spanspace.active(kept(spark, sf, "event_user_day"), 3481)
    x, y = (a.where(F.col("step") == s).select("mc_id", F.lit(True).alias(n)) for s, n in ((10, "x"), (11, "y")))
    return x.join(y, "mc_id", "full_outer").select("mc_id", F.when(F.col("y").isNull(), "left").when(F.col("x").isNull(), "came").otherwise("both").alias("how"))


# Aggregates


@register("agg_order_stats", f"WITH {S.iv('order_price')} SELECT min(vmin) AS low, max(vmax) AS high, count(*) AS n, count(DISTINCT vmax) AS n_vmax, count(*) FILTER (vmax - vmin > 5000000) AS wide FROM iv")
def agg_order_stats(spark: SparkSession, sf: str) -> DataFrame:
    return kept(spark, sf, "order_price").agg(F.min("vmin").alias("low"), F.max("vmax").alias("high"), F.count(F.lit(1)).alias("n"), F.count_distinct("vmax").alias("n_vmax"), F.count(F.when(F.col("vmax") - F.col("vmin") > 5_000_000, 1)).alias("wide"))


@register("agg_extreme_blocks", f"WITH {S.iv('order_price')}, j AS (SELECT n_name, mc_id, vmax - vmin AS width FROM iv JOIN orders ON o_orderkey = mc_id JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey) SELECT n_name, arg_max(mc_id, width * 100000000 + mc_id) AS widest, max(width) AS width FROM j GROUP BY n_name")
def agg_extreme(spark: SparkSession, sf: str) -> DataFrame:
    orders, customer, nation = (D.table(spark, sf, t) for t in ("orders", "customer", "nation"))
    j = kept(spark, sf, "order_price").join(orders, F.col("mc_id") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    j = j.withColumn("width", F.col("vmax") - F.col("vmin"))
    return j.groupBy("n_name").agg(F.max_by("mc_id", F.struct("width", "mc_id")).alias("widest"), F.max("width").alias("width"))


@register("linearity_triangles", f"{_CELLS}, {S.iv('ship_cube')}, t AS (SELECT lam, sum({_SIZES}[case_no + 1]) AS triangles FROM k WHERE case_no NOT IN (0, 255) GROUP BY lam), a AS (SELECT lam, count(*) AS active FROM iv JOIN l ON vmin < lam AND vmax >= lam GROUP BY lam) SELECT round(corr(triangles, active), 6) AS correlation, round(regr_slope(triangles, active), 6) AS slope FROM t JOIN a USING (lam)")
def linearity(spark: SparkSession, sf: str) -> DataFrame:
    """Triangles against active blocks over the isovalues: work follows output."""
    mc = materialise(D.ship_metacells(spark, sf), "ship")
    hit = spanspace.active_each(mc, _SHIP_LAMS, True)
    rows = hit.groupBy("lam").agg(F.count(F.lit(1)).alias("active")).join(mesh.triangle_counts(hit, D.SHIP_CUBE), "lam")
    return measures.linearity(rows, "active", "triangles")


@register("rollup_nation_bal", f"SELECT r_name, n_name, c_mktsegment, min({S.cents('c_acctbal')}) AS vmin, max({S.cents('c_acctbal')}) AS vmax, CAST(grouping(r_name, n_name, c_mktsegment) AS BIGINT) AS level FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP (r_name, n_name, c_mktsegment)")
def rollup_nation(spark: SparkSession, sf: str) -> DataFrame:
    """A pyramid of intervals: segments in nations in regions."""
    d = D.table(spark, sf, "customer").join(F.broadcast(D.table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(D.table(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return d.rollup("r_name", "n_name", "c_mktsegment").agg(F.min(D.cents("c_acctbal")).alias("vmin"), F.max(D.cents("c_acctbal")).alias("vmax"), F.grouping_id().alias("level"))


_WEEK = "CAST((day(ts) - 1) // 7 AS INTEGER)"


@register("cube_type_week", f"SELECT coalesce(event_type, 'all') AS event_type, coalesce(week, -1) AS week, min(v) AS vmin, max(v) AS vmax, count(*) FILTER (v >= 3481) AS above, count(*) AS n FROM (SELECT event_type, {_WEEK} AS week, {S.cents('value')} AS v FROM events) GROUP BY CUBE (event_type, week)")
def cube_type_week(spark: SparkSession, sf: str) -> DataFrame:
    d = D.table(spark, sf, "events").select("event_type", F.expr("cast((dayofmonth(ts) - 1) div 7 as int)").alias("week"), D.cents("value").alias("v"))
    return d.cube("event_type", "week").agg(F.min("v").alias("vmin"), F.max("v").alias("vmax"), F.count(F.when(F.col("v") >= 3481, 1)).alias("above"), F.count(F.lit(1)).alias("n")).na.fill("all", ["event_type"]).na.fill(-1, ["week"])


@register("gsets_step_type", f"SELECT coalesce(step, -1) AS step, coalesce(event_type, 'all') AS event_type, min(v) AS vmin, max(v) AS vmax FROM (SELECT CAST(day(ts) - 1 AS INTEGER) AS step, event_type, {S.cents('value')} AS v FROM events) GROUP BY GROUPING SETS ((step), (event_type), ())")
def gsets(spark: SparkSession, sf: str) -> DataFrame:
    d = D.table(spark, sf, "events").select(D.event_day().alias("step"), "event_type", D.cents("value").alias("v"))
    return d.groupingSets([["step"], ["event_type"], []], "step", "event_type").agg(F.min("v").alias("vmin"), F.max("v").alias("vmax")).na.fill("all", ["event_type"]).na.fill(-1, ["step"])


# Windows


@register("win_stripe_rank", f"WITH {S.iv('event_user_day')} SELECT step, mc_id, row_number() OVER (PARTITION BY step ORDER BY vmax DESC, vmin, mc_id) AS place FROM iv")
def win_stripe_rank(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("step").orderBy(F.desc("vmax"), "vmin", "mc_id")
    return kept(spark, sf, "event_user_day").select("step", "mc_id", F.row_number().over(w).cast("long").alias("place"))


@register("stripe_steps_p4", f"""WITH {S.iv('event_user_day')}, n AS (SELECT step, count(*) AS n, greatest(1, CAST(floor(sqrt(count(*) // 4)) AS BIGINT)) AS k FROM iv GROUP BY step),
f AS (SELECT iv.*, CAST(ceil(n / k) AS BIGINT) AS s, row_number() OVER (PARTITION BY step ORDER BY vmax DESC, vmin, mc_id) - 1 AS first FROM iv JOIN n USING (step)),
g AS (SELECT *, first // s AS set_id FROM f), h AS (SELECT *, set_id * s + row_number() OVER (PARTITION BY step, set_id ORDER BY vmin, vmax DESC, mc_id) - 1 AS pos FROM g)
SELECT step, mc_id, set_id, pos, CAST(pos % 4 AS INTEGER) AS disk FROM h""")
def stripe_steps(spark: SparkSession, sf: str) -> DataFrame:
    return stripe.stripe_steps(kept(spark, sf, "event_user_day"), 4).select("step", "mc_id", "set_id", "pos", "disk")


@register("win_rank_dense", f"WITH {S.iv('event_user_day')} SELECT step, mc_id, rank() OVER w AS r, dense_rank() OVER w AS d FROM iv WINDOW w AS (PARTITION BY step ORDER BY vmax DESC)")
def win_rank(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("step").orderBy(F.desc("vmax"))
    return kept(spark, sf, "event_user_day").select("step", "mc_id", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"))


@register("win_ntile_slabs", f"WITH {S.iv('event_user_day')} SELECT step, mc_id, ntile(4) OVER (PARTITION BY step ORDER BY mc_id) AS slab FROM iv")
def win_ntile(spark: SparkSession, sf: str) -> DataFrame:
    return kept(spark, sf, "event_user_day").select("step", "mc_id", F.ntile(4).over(Window.partitionBy("step").orderBy("mc_id")).cast("long").alias("slab"))


_STEP_ACTIVE = f"WITH {S.iv('event_user_day')}, a AS (SELECT step, count(*) AS active FROM iv WHERE vmin <= 3481 AND vmax >= 3481 GROUP BY step)"


def _step_active(spark: SparkSession, sf: str) -> DataFrame:
    """One row a step: small enough for a window without partitions (steps are hundreds, rarely thousands)."""
    a = spanspace.active(kept(spark, sf, "event_user_day"), 3481).groupBy("step").agg(F.count(F.lit(1)).alias("active"))
    return a.withColumn("all", F.lit(0))


@register("win_step_delta", f"{_STEP_ACTIVE} SELECT step, active, active - lag(active, 1, active) OVER (ORDER BY step) AS delta, lead(active, 1, -1) OVER (ORDER BY step) AS next FROM a")
def win_step_delta(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("all").orderBy("step")
    return _step_active(spark, sf).select("step", "active", (F.col("active") - F.coalesce(F.lag("active").over(w), "active")).alias("delta"), F.lead("active", 1, -1).over(w).alias("next"))


@register("win_range_7d", f"{_STEP_ACTIVE} SELECT step, CAST(sum(active) OVER (ORDER BY step RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM a")
def win_range(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("all").orderBy("step").rangeBetween(-6, 0)
    return _step_active(spark, sf).select("step", F.sum("active").over(w).alias("week"))


@register("win_smooth5", f"SELECT x, y, z, round(avg(v) OVER (PARTITION BY y, z ORDER BY x ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 4) AS v FROM ({S.SHIP_CUBE_SQL})")
def win_smooth(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("y", "z").orderBy("x").rowsBetween(-2, 2)
    return D.ship_cube(spark, sf).select("x", "y", "z", F.round(F.avg("v").over(w), 4).alias("v"))


# Order and sets


@register("topk_isovalue", f"WITH {S.iv('order_qty')}, c AS (SELECT v AS lam, (SELECT count(*) FROM iv WHERE vmin <= v AND vmax >= v) AS active FROM (SELECT DISTINCT unnest([vmin, vmax]) AS v FROM iv)) SELECT lam, active FROM c ORDER BY active DESC, lam LIMIT 5")
def topk_isovalue(spark: SparkSession, sf: str) -> DataFrame:
    return spanspace.active_curve(kept(spark, sf, "order_qty")).orderBy(F.desc("active"), "lam").limit(5)


@register("topk_bricks", f"WITH {S.index('order_qty')} SELECT node, vmax, n_mc FROM b ORDER BY n_mc DESC, node, vmax LIMIT 10")
def topk_bricks(spark: SparkSession, sf: str) -> DataFrame:
    return compact_index.build_compact_index(kept(spark, sf, "order_qty")).bricks.select("node", "vmax", "n_mc").orderBy(F.desc("n_mc"), "node", "vmax").limit(10)


def _two(spark: SparkSession, sf: str) -> list[DataFrame]:
    iv = kept(spark, sf, "order_date")
    return [spanspace.active(iv, v).select("mc_id") for v in (385, 1247)]


_SETS = f"WITH {S.iv('order_date')} SELECT mc_id FROM iv WHERE vmin <= 385 AND vmax >= 385 {{}} SELECT mc_id FROM iv WHERE vmin <= 1247 AND vmax >= 1247"


@register("setop_both", _SETS.format("INTERSECT"))
def setop_both(spark: SparkSession, sf: str) -> DataFrame:
    a, b = _two(spark, sf)
    return a.intersect(b)


@register("setop_only_first", _SETS.format("EXCEPT"))
def setop_only_first(spark: SparkSession, sf: str) -> DataFrame:
    a, b = _two(spark, sf)
    return a.exceptAll(b)


@register("setop_endpoints", f"WITH {S.iv('order_price')} SELECT vmin AS v FROM iv UNION SELECT vmax FROM iv")
def setop_endpoints(spark: SparkSession, sf: str) -> DataFrame:
    iv = kept(spark, sf, "order_price")
    return iv.select(F.col("vmin").alias("v")).union(iv.select("vmax")).distinct()


# Scalars: strings, dates, bits, arrays, maps, json


@register("str_text_bytes", S.IV["text_bytes"])
def str_text_bytes(spark: SparkSession, sf: str) -> DataFrame:
    return D.text_intervals(spark, sf)


@register("str_page_host", "SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, min(length(html)) AS vmin, max(length(html)) AS vmax, count(*) AS n FROM pages GROUP BY host")
def str_page_host(spark: SparkSession, sf: str) -> DataFrame:
    n = F.char_length("html").cast("long")
    return D.table(spark, sf, "pages").groupBy(F.regexp_extract("url", "://([^/?#]*)", 1).alias("host")).agg(F.min(n).alias("vmin"), F.max(n).alias("vmax"), F.count(F.lit(1)).alias("n"))


@register("date_step_parts", f"SELECT date_diff('day', DATE '2024-01-01', CAST(date_trunc('week', ts) AS DATE)) AS week, hour(ts) AS hour, min({S.cents('value')}) AS vmin, max({S.cents('value')}) AS vmax FROM events GROUP BY 1, 2")
def date_parts(spark: SparkSession, sf: str) -> DataFrame:
    week = F.datediff(F.date_trunc("week", "ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long")
    return D.table(spark, sf, "events").groupBy(week.alias("week"), F.hour("ts").cast("long").alias("hour")).agg(F.min(D.cents("value")).alias("vmin"), F.max(D.cents("value")).alias("vmax"))


@register("bits_node", f"WITH {S.index('order_qty')} SELECT DISTINCT lo, hi, level, node FROM p")
def bits_node(spark: SparkSession, sf: str) -> DataFrame:
    iv = kept(spark, sf, "order_qty")
    return compact_index.assign_nodes(iv, spanspace.endpoints(iv)).select("lo", "hi", "level", "node").distinct()


@register("bits_path", f"WITH {S.iv('order_date')}, e AS (SELECT DISTINCT unnest([vmin, vmax]) AS v FROM iv), {S.lams([385, 1250, 2438])}, q AS (SELECT lam, (SELECT count(*) FROM e WHERE v <= lam) AS q, length(bin((SELECT count(*) FROM e))) AS top FROM l), k AS (SELECT lam, q, unnest(range(top)) AS level FROM q) SELECT CAST(lam AS BIGINT) AS lam, level, ((q >> (level + 1)) << (level + 1)) + (1 << level) AS node FROM k")
def bits_path(spark: SparkSession, sf: str) -> DataFrame:
    """Search paths as columns: one row for each level."""
    ends = spanspace.endpoint_values(kept(spark, sf, "order_date"))
    lams = lam_table(spark, [385, 1250, 2438]).select(F.col("lam").cast("long").alias("lam"))
    n = ends.count()
    q = ends.join(F.broadcast(lams), F.col("v") <= F.col("lam")).groupBy("lam").agg(F.count(F.lit(1)).alias("q"))
    d = q.select("lam", "q", F.explode(F.sequence(F.lit(0), F.lit(trees.height(n) - 1))).alias("level"))
    node = F.expr("shiftleft(shiftright(q, level + 1), level + 1) + shiftleft(1L, level)")
    return d.select("lam", F.col("level").cast("long").alias("level"), node.alias("node"))


register("arr_vec_interval", S.IV["vec_block"])(D.vec_block)

_VEC = "SELECT vec_id AS step, i % 4 AS x, (i // 4) % 4 AS y, i // 16 AS z, CAST(embedding[i + 1] AS DOUBLE) AS v FROM (SELECT vec_id, embedding, unnest(range(64)) AS i FROM embeddings)"


@register("arr_vec_vertices", f"SELECT step AS vec_id, CAST(x AS INTEGER) AS x, CAST(y AS INTEGER) AS y, CAST(z AS INTEGER) AS z, v FROM ({_VEC})")
def arr_vec_vertices(spark: SparkSession, sf: str) -> DataFrame:
    d = D.table(spark, sf, "embeddings").select("vec_id", F.posexplode("embedding").alias("i", "v"))
    return d.select("vec_id", (F.col("i") % 4).alias("x"), F.expr("cast((i div 4) % 4 as int)").alias("y"), F.expr("cast(i div 16 as int)").alias("z"), F.col("v").cast("double").alias("v"))


@register("arr_cell_cases", f"WITH c AS ({S.cells(_VEC, 'step')}), l(lam) AS (VALUES (0.0)) SELECT step AS mc_id, CAST(x + 3 * y + 9 * z AS INTEGER) AS cell, {S.CASE} AS case_no FROM c, l")
def arr_cell_cases(spark: SparkSession, sf: str) -> DataFrame:
    d = mesh.cells_of(D.vec_metacells(spark, sf), D.VEC_BLOCK)
    return d.select("mc_id", "cell", mesh.case_of(F.col("corners"), 0.0).alias("case_no"))


@register("arr_slices", f"SELECT step AS vec_id, CAST(z AS INTEGER) AS z, min(v) AS vmin, max(v) AS vmax FROM ({_VEC}) GROUP BY step, z")
def arr_slices(spark: SparkSession, sf: str) -> DataFrame:
    """One interval for each plane of a block, without exploding vertices."""
    planes = F.transform(F.sequence(F.lit(0), F.lit(3)), lambda k: F.slice("embedding", k * 16 + 1, 16))
    d = D.table(spark, sf, "embeddings").select("vec_id", F.posexplode(planes).alias("z", "p"))
    return d.select("vec_id", "z", F.array_min("p").cast("double").alias("vmin"), F.array_max("p").cast("double").alias("vmax"))


@register("map_case_counts", f"{_CELLS} SELECT case_no, count(*) AS n FROM k WHERE lam = 90 AND case_no NOT IN (0, 255) GROUP BY case_no")
def map_case_counts(spark: SparkSession, sf: str) -> DataFrame:
    """Counts by case, kept as a map for one moment (at most 254 entries) and given as rows."""
    c = mesh.active_cells(spanspace.active(D.ship_metacells(spark, sf), 90, True), D.SHIP_CUBE, 90).groupBy("case").agg(F.count(F.lit(1)).alias("n"))
    m = c.agg(F.map_from_entries(F.collect_list(F.struct("case", "n"))).alias("m"))
    return m.select(F.explode("m").alias("case_no", "n"))


@register("json_scalar", "SELECT user_id, CAST(min(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS vmin, CAST(max(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS vmax FROM events GROUP BY user_id")
def json_scalar(spark: SparkSession, sf: str) -> DataFrame:
    k = F.from_json("props", "k long").getField("k")
    return D.table(spark, sf, "events").groupBy("user_id").agg(F.min(k).alias("vmin"), F.max(k).alias("vmax"))


# SQL


def _views(spark: SparkSession, sf: str) -> None:
    kept(spark, sf, "order_qty").createOrReplaceTempView("iso_iv")


@register("sub_median_lambda", f"WITH {S.iv('order_qty')} SELECT count(*) AS active FROM iv WHERE vmin <= (SELECT quantile_disc(v, 0.5) FROM (SELECT DISTINCT unnest([vmin, vmax]) AS v FROM iv)) AND vmax >= (SELECT quantile_disc(v, 0.5) FROM (SELECT DISTINCT unnest([vmin, vmax]) AS v FROM iv))")
def sub_median(spark: SparkSession, sf: str) -> DataFrame:
    """The middle endpoint as a scalar subquery."""
    _views(spark, sf)
    middle = "(SELECT percentile_disc(0.5) WITHIN GROUP (ORDER BY v) FROM (SELECT DISTINCT explode(array(vmin, vmax)) AS v FROM iso_iv))"
    return spark.sql(f"SELECT count(*) AS active FROM iso_iv WHERE vmin <= {middle} AND vmax >= {middle}")


@register("sub_exists_active", f"WITH {S.iv('order_qty')} SELECT o_orderpriority, count(*) AS n FROM orders WHERE EXISTS (SELECT 1 FROM iv WHERE mc_id = o_orderkey AND vmin <= 2 AND vmax >= 2) GROUP BY o_orderpriority")
def sub_exists(spark: SparkSession, sf: str) -> DataFrame:
    _views(spark, sf)
    D.table(spark, sf, "orders").createOrReplaceTempView("iso_orders")
    return spark.sql("SELECT o_orderpriority, count(*) AS n FROM iso_orders WHERE EXISTS (SELECT 1 FROM iso_iv WHERE mc_id = o_orderkey AND vmin <= 2 AND vmax >= 2) GROUP BY o_orderpriority")


@register("sql_active_view", f"WITH {S.iv('order_qty')} SELECT mc_id, vmin, vmax FROM iv WHERE vmin <= 43 AND vmax >= 43")
def sql_active_view(spark: SparkSession, sf: str) -> DataFrame:
    _views(spark, sf)
    return spark.sql("WITH hit AS (SELECT * FROM iso_iv WHERE vmin <= :lam AND vmax >= :lam) SELECT mc_id, vmin, vmax FROM hit", args={"lam": 43})


@register("udf_node", f"WITH {S.index('order_qty')} SELECT node, level, count(*) AS n FROM p GROUP BY node, level")
def udf_node(spark: SparkSession, sf: str) -> DataFrame:
    """Nodes through the SQL functions iso_level and iso_node."""
    trees.register_sql(spark)
    iv = kept(spark, sf, "order_qty")
    compact_index.assign_nodes(iv, spanspace.endpoints(iv)).select("lo", "hi").createOrReplaceTempView("iso_ranks")
    return spark.sql("SELECT iso_node(lo, hi) AS node, iso_level(lo, hi) AS level, count(*) AS n FROM iso_ranks GROUP BY 1, 2")


@register("udtf_path", f"WITH {S.index('order_qty')}, {S.lams([2, 25, 43])}, qs AS (SELECT lam, (SELECT count(*) FROM e WHERE v <= lam) AS q FROM l), k AS (SELECT lam, q, unnest(range(length(bin((SELECT count(*) FROM e))))) AS level FROM qs) SELECT CAST(lam AS BIGINT) AS lam, CAST(level AS INTEGER) AS level, ((q >> (level + 1)) << (level + 1)) + (1 << level) AS node, CASE WHEN ((q >> (level + 1)) << (level + 1)) + (1 << level) <= q THEN 'right' ELSE 'left' END AS side FROM k")
def udtf_path(spark: SparkSession, sf: str) -> DataFrame:
    """Paths through the table function iso_path, joined laterally to a list of isovalues."""
    trees.register_sql(spark)
    ends = spanspace.endpoint_values(kept(spark, sf, "order_qty"))
    lams = lam_table(spark, [2, 25, 43]).select(F.col("lam").cast("long").alias("lam"))
    top = trees.height(ends.count())
    ends.join(F.broadcast(lams), F.col("v") <= F.col("lam")).groupBy("lam").agg(F.count(F.lit(1)).alias("q")).createOrReplaceTempView("iso_q")
    return spark.sql(f"SELECT lam, p.level, p.node, p.side FROM iso_q, LATERAL iso_path(CAST(q AS INT), {top}) p")


# Streams: batch twins

_EV = f"SELECT event_id, ts, user_id, {S.cents('value')} AS v FROM events"


@register("tumbling_intervals", f"SELECT epoch_us(time_bucket(INTERVAL 1 DAY, ts)) AS start, user_id, min(v) AS vmin, max(v) AS vmax, count(*) AS n FROM ({_EV}) GROUP BY 1, 2")
def tumbling(spark: SparkSession, sf: str) -> DataFrame:
    return streams.window_intervals(D.table(spark, sf, "events")).withColumn("start", F.unix_micros("start"))


@register("sliding_intervals", f"SELECT epoch_us(time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR * k) AS start, user_id, min(v) AS vmin, max(v) AS vmax, count(*) AS n FROM ({_EV}), range(4) r(k) GROUP BY 1, 2")
def sliding(spark: SparkSession, sf: str) -> DataFrame:
    return streams.window_intervals(D.table(spark, sf, "events"), "1 day", "6 hours").withColumn("start", F.unix_micros("start"))


@register("session_intervals", f"WITH e AS ({_EV}), g AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM e WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT epoch_us(min(ts)) AS start, epoch_us(max(ts) + INTERVAL 6 HOUR) AS \"end\", user_id, min(v) AS vmin, max(v) AS vmax, count(*) AS n FROM s GROUP BY user_id, k")
def sessions(spark: SparkSession, sf: str) -> DataFrame:
    d = streams.session_intervals(D.table(spark, sf, "events"))
    return d.withColumn("start", F.unix_micros("start")).withColumn("end", F.unix_micros("end"))


@register("watched_intervals", f"SELECT CAST(lam AS BIGINT) AS lam, user_id, count(*) AS n FROM (SELECT CAST(time_bucket(INTERVAL 1 DAY, ts) AS TIMESTAMP) AS start, user_id, min(v) AS vmin, max(v) AS vmax FROM ({_EV}) GROUP BY 1, 2) JOIN (VALUES (172), (3481)) l(lam) ON vmin <= lam AND lam <= vmax GROUP BY 1, 2")
def watched(spark: SparkSession, sf: str) -> DataFrame:
    hit = streams.watch(streams.window_intervals(D.table(spark, sf, "events")), lam_table(spark, [172, 3481]))
    return hit.groupBy(F.col("lam").cast("long").alias("lam"), "user_id").agg(F.count(F.lit(1)).alias("n"))
