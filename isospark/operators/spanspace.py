"""Intervals as points (vmin, vmax): endpoint ranks, histograms, regime figures, active counts."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shared import position_within, running_totals


def endpoint_values(iv: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    return iv.select(*by, F.explode(F.array("vmin", "vmax")).alias("v")).distinct()


def endpoints(iv: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """Distinct endpoints with ranks 1..n, for each group of `by` (a step, a disk) on its own."""
    values = endpoint_values(iv, by)
    return position_within(values, by, [F.col("v")], "rank").withColumn("rank", F.col("rank") + 1)


def span_histogram(iv: DataFrame) -> DataFrame:
    return iv.groupBy("vmin", "vmax").agg(F.count(F.lit(1)).alias("cnt"))


def regime(iv: DataFrame, approximate: bool = False) -> DataFrame:
    """One row: n_metacells, n_intervals, n_endpoints, n_vmax.

    Exact counts pre-aggregate distinct pairs, then their two projections; the
    approximate form is one pass with fixed memory.
    """
    if approximate:
        both = F.explode(F.array("vmin", "vmax"))
        one = iv.agg(F.count(F.lit(1)).alias("n_metacells"), F.approx_count_distinct(F.struct("vmin", "vmax")).alias("n_intervals"), F.approx_count_distinct("vmax").alias("n_vmax"))
        return one.join(iv.select(both.alias("v")).agg(F.approx_count_distinct("v").alias("n_endpoints")))
    h = span_histogram(iv)
    marks = h.select(
        F.explode(
            F.array(
                F.struct(F.lit("pair").alias("kind"), F.struct("vmin", "vmax").alias("k"), F.col("cnt").alias("c")),
                F.struct(F.lit("end").alias("kind"), F.struct("vmin", F.col("vmin").alias("vmax")).alias("k"), F.lit(0).cast("long").alias("c")),
                F.struct(F.lit("end").alias("kind"), F.struct(F.col("vmax").alias("vmin"), "vmax").alias("k"), F.lit(0).cast("long").alias("c")),
                F.struct(F.lit("max").alias("kind"), F.struct(F.col("vmax").alias("vmin"), "vmax").alias("k"), F.lit(0).cast("long").alias("c")),
            )
        ).alias("m")
    )
    distinct = marks.groupBy("m.kind", "m.k").agg(F.sum("m.c").alias("c"))
    n = lambda kind: F.count(F.when(F.col("kind") == kind, 1))
    return distinct.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n_metacells"), n("pair").alias("n_intervals"), n("end").alias("n_endpoints"), n("max").alias("n_vmax"))


def active_curve(iv: DataFrame) -> DataFrame:
    """(lam, active) for every endpoint: intervals begun minus intervals ended before it.

    Events are summed for each value first, then run along the order of values.
    """
    begun = iv.groupBy(F.col("vmin").alias("v")).agg(F.count(F.lit(1)).alias("begin")).withColumn("end", F.lit(0).cast("long"))
    ended = iv.groupBy(F.col("vmax").alias("v")).agg(F.count(F.lit(1)).alias("end")).withColumn("begin", F.lit(0).cast("long"))
    events = begun.unionByName(ended).groupBy("v").agg(F.sum("begin").alias("begin"), F.sum("end").alias("end"))
    sums = running_totals(events, [F.col("v")], {"begun": "begin", "ended": "end"})
    return sums.select(F.col("v").alias("lam"), (F.col("begun") - F.col("ended") + F.col("end")).alias("active"))


def active(iv: DataFrame, lam, strict: bool = False) -> DataFrame:
    """Full scan: the intervals that hold the isovalue. strict: some vertex below, some at or above it."""
    return iv.where((F.col("vmin") < lam) & (F.col("vmax") >= lam)) if strict else iv.where((F.col("vmin") <= lam) & (F.col("vmax") >= lam))


def active_for(iv: DataFrame, lams: DataFrame) -> DataFrame:
    """(lam, rows) for a list of isovalues: one pass, the list (a stated query set) is broadcast."""
    return iv.join(F.broadcast(lams), (F.col("vmin") <= F.col("lam")) & (F.col("lam") <= F.col("vmax")))


def active_each(iv: DataFrame, lams: list, strict: bool = False) -> DataFrame:
    """(lam, rows) for a short list of isovalues: one pass and no join, a row is repeated for its own isovalues only."""
    low = lambda v: F.col("vmin") < v if strict else F.col("vmin") <= v
    own = F.filter(F.array(*[F.lit(v) for v in lams]), lambda v: low(v) & (F.col("vmax") >= v))
    return iv.withColumn("lam", F.explode(own))


def active_band(iv: DataFrame, low, high) -> DataFrame:
    """Intervals that hold any value of [low, high]."""
    return iv.where((F.col("vmin") <= high) & (F.col("vmax") >= low))


def overlapping_pairs(left: DataFrame, right: DataFrame, width) -> DataFrame:
    """(a, b) of overlapping intervals: each meets in the bucket where the later of both starts."""
    cut = lambda d, n: d.select(F.col("mc_id").alias(n), F.col("vmin").alias(f"{n}_lo"), F.col("vmax").alias(f"{n}_hi"), F.explode(F.sequence(F.floor(F.col("vmin") / width), F.floor(F.col("vmax") / width))).alias("bucket"))
    j = cut(left, "a").join(cut(right, "b"), "bucket")
    j = j.where((F.col("a_lo") <= F.col("b_hi")) & (F.col("b_lo") <= F.col("a_hi")))
    return j.where(F.col("bucket") == F.floor(F.greatest("a_lo", "b_lo") / width)).select("a", "b")
