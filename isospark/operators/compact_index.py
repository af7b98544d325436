"""The compact interval index: intervals in tree nodes, bricks of one vmax, and their layout.

Static variant: the node of an interval follows from the ranks of its ends alone, no
round trips. Adaptive variant: each node splits at the middle endpoint still present in it. Truncated
variant: a fixed number of splitters; what crosses none lies in leaf buckets.
Every function works for each group of `by` (steps, disks) on its own.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.trees import centre_shift, height, level_of, node_of
from ..shared import SMALL, global_position, materialise, position_within
from .spanspace import endpoints


@dataclass
class CompactIndex:
    """Relations of one index. n: endpoints (0 where `by` makes many indexes); shift: added to ranks."""

    endpoints: DataFrame
    placed: DataFrame
    bricks: DataFrame
    nodes: DataFrame
    variant: str = "static"
    n: int = 0
    shift: int = 0
    splitters: tuple = ()
    known: dict = field(default_factory=dict)  # small tables that lookups have fetched once


def assign_nodes(iv: DataFrame, ends: DataFrame, by: Sequence[str] = (), shift: int = 0, n: int | None = None) -> DataFrame:
    """iv with lo, hi (ranks), level and node. The dictionary is broadcast while it is small, else joined twice."""
    n = ends.limit(SMALL + 1).count() if n is None else n
    small = (lambda d: F.broadcast(d)) if n <= SMALL else (lambda d: d)
    lo = small(ends.select(*by, F.col("v").alias("vmin"), (F.col("rank") + shift).alias("lo")))
    hi = small(ends.select(*by, F.col("v").alias("vmax"), (F.col("rank") + shift).alias("hi")))
    out = iv.join(lo, [*by, "vmin"]).join(hi, [*by, "vmax"])
    return out.withColumn("level", level_of(F.col("lo"), F.col("hi"))).withColumn("node", node_of(F.col("lo"), F.col("hi")))


def layout_order() -> list:
    return [F.desc("level"), F.col("node"), F.desc("vmax"), F.col("vmin"), F.col("mc_id")]


def place(assigned: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """pos of each metacell on disk: root first, inside a node by vmax falling, inside a brick by vmin rising."""
    return position_within(assigned, by, layout_order())


def bricks_of(placed: DataFrame, by: Sequence[str] = (), key: str = "vmax") -> DataFrame:
    """Index list: for each node and vmax the smallest vmin, where the brick starts and how many it has."""
    extra = [F.max("vmax").alias("vmax")] if key != "vmax" else []
    return placed.groupBy(*by, "node", key).agg(F.max("level").alias("level"), *extra, F.min("vmin").alias("min_vmin"), F.min("pos").alias("start_pos"), F.count(F.lit(1)).alias("n_mc"))


def nodes_of(bricks: DataFrame, splits: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """node, level, split value, number of bricks."""
    return bricks.groupBy(*by, "node").agg(F.max("level").alias("level"), F.count(F.lit(1)).alias("n_bricks")).join(splits, [*by, "node"], "left")


def build_compact_index(iv: DataFrame, variant: str = "static", by: Sequence[str] = (), centre: bool = False, tree_height: int = 6, median_of: str = "distinct") -> CompactIndex:
    """iv: mc_id, vmin, vmax and the columns of `by`; others pass through to the placed relation."""
    if variant == "median":
        return build_median(iv, by, median_of)
    if variant == "truncated":
        return build_truncated(iv, tree_height)
    ends = endpoints(iv, by)
    ends = materialise(ends, "ends") if by else ends
    n = ends.count()
    shift = centre_shift(n) if centre and not by else 0
    # written with its positions, in their order: ranges of pos reach the scan
    placed = materialise(place(assign_nodes(iv, ends, by, shift, n), by), "placed")
    bricks = bricks_of(placed, by)
    splits = ends.select(*by, (F.col("rank") + shift).alias("node"), F.col("v").alias("split"))
    return CompactIndex(ends, placed, bricks, nodes_of(bricks, splits, by), "static", 0 if by else n, shift)


def build_median(iv: DataFrame, by: Sequence[str] = (), median_of: str = "distinct", exact_limit: int = 1_000_000) -> CompactIndex:
    """Rounds over the span histogram, not over metacells: place what holds the middle endpoint, split the rest.

    Node ids number a binary heap (root 1). Nodes with more than exact_limit endpoints take
    an approximate middle: any splitter gives right answers, it only shapes the tree.
    """
    left = iv.groupBy(*by, "vmin", "vmax").agg(F.count(F.lit(1)).alias("c")).withColumn("node", F.lit(1).cast("long"))
    left = materialise(left, "left")
    done, depth = [], 0
    while not left.isEmpty():
        group = [*by, "node"]
        ends = left.select(*group, F.explode(F.array("vmin", "vmax")).alias("v"), "c")
        weighted = ends.groupBy(*group, "v").agg(F.sum(F.lit(1) if median_of == "distinct" else F.col("c")).alias("w"))
        if median_of == "distinct":
            weighted = weighted.withColumn("w", F.lit(1).cast("long"))
        total = weighted.groupBy(*group).agg(F.count(F.lit(1)).alias("values"), F.sum("w").alias("all"), F.percentile_approx("v", 0.5, 10_000).alias("rough"))
        along = Window.partitionBy(*group).orderBy("v").rowsBetween(Window.unboundedPreceding, 0)
        fine = weighted.join(total.where(F.col("values") <= exact_limit), group).withColumn("upto", F.sum("w").over(along))
        middle = fine.where(2 * F.col("upto") >= F.col("all")).groupBy(*group).agg(F.min("v").alias("split"))
        middle = middle.unionByName(total.where(F.col("values") > exact_limit).select(*group, F.col("rough").alias("split")))
        told = materialise(left.join(middle, group), "told")
        here = (F.col("vmin") <= F.col("split")) & (F.col("split") <= F.col("vmax"))
        done.append(told.where(here).select(*by, "vmin", "vmax", "node", F.lit(-depth).alias("level"), "split"))
        left = materialise(told.where(~here).select(*by, "vmin", "vmax", "c", (2 * F.col("node") + (F.col("vmin") > F.col("split")).cast("long")).alias("node")), "left")
        depth += 1
    if not done:
        placed = place(iv.withColumn("node", F.lit(1).cast("long")).withColumn("level", F.lit(0)).withColumn("split", F.col("vmin")), by)
    else:
        where = done[0]
        for more in done[1:]:
            where = where.unionByName(more)
        placed = place(iv.join(materialise(where, "where"), [*by, "vmin", "vmax"]), by)
    placed = materialise(placed, "placed")
    bricks = bricks_of(placed, by)
    splits = placed.groupBy(*by, "node").agg(F.min("split").alias("split"))
    return CompactIndex(endpoints(iv, by), placed, bricks, nodes_of(bricks, splits, by), "median")


def build_truncated(iv: DataFrame, tree_height: int = 6) -> CompactIndex:
    """2**height - 1 splitters at approximate quantiles of the endpoints; a brick is one gap between splitters.

    A brick keeps its true largest vmax and smallest vmin, and rows are checked again
    when read, so the answers are exact. Leaf buckets (negative nodes) have one brick each.
    """
    m = (1 << tree_height) - 1
    row = iv.select(F.explode(F.array("vmin", "vmax")).alias("v")).agg(F.percentile_approx("v", [(i + 1) / (m + 1) for i in range(m)], 10_000).alias("q")).first()
    cuts = sorted(set(row["q"] or ()))
    marks = F.array(*[F.lit(c) for c in cuts]) if cuts else F.array().cast("array<double>")
    lo = (F.size(F.filter(marks, lambda s: s < F.col("vmin"))) + 1).cast("long")
    hi = F.size(F.filter(marks, lambda s: s <= F.col("vmax"))).cast("long")
    a = iv.withColumn("lo", lo).withColumn("hi", hi)
    crossing = F.col("lo") <= F.col("hi")
    a = a.withColumn("level", F.when(crossing, level_of(F.col("lo"), F.col("hi"))).otherwise(-1))
    a = a.withColumn("node", F.when(crossing, node_of(F.col("lo"), F.col("hi"))).otherwise(-F.col("lo")))
    a = a.withColumn("bin", F.when(crossing, F.col("hi")).otherwise(0))
    placed = materialise(global_position(a, [F.desc("level"), F.col("node"), F.desc("bin"), F.col("vmin"), F.col("mc_id")]), "placed")
    bricks = bricks_of(placed, key="bin")
    splits = iv.sparkSession.createDataFrame(list(enumerate(cuts, 1)), f"node long, split {iv.schema['vmin'].dataType.simpleString()}")
    return CompactIndex(splits.select(F.col("split").alias("v"), F.col("node").alias("rank")), placed, bricks, nodes_of(bricks, splits), "truncated", len(cuts), 0, tuple(cuts))


def index_bytes(entries: int, scalar: int, pointer: int = 4) -> int:
    """Two scalars and a pointer for each brick."""
    return entries * (2 * scalar + pointer)


def size_report(index: CompactIndex) -> DataFrame:
    """level, bricks, nodes: what the size bound counts."""
    return index.bricks.groupBy("level").agg(F.count(F.lit(1)).alias("bricks"), F.count_distinct("node").alias("nodes"))


def level_bound(n: int, nodes: int = 0, adaptive: bool = False) -> int:
    """Most bricks a level can have: static (n+1)//2; adaptive n//2 and one for each node (middles round)."""
    return n // 2 + nodes if adaptive else (n + 1) // 2


def height_bound(n: int) -> int:
    return height(n)
