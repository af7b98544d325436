"""Dealing metacells to p disks so that every isovalue loads all disks almost equally."""

from __future__ import annotations

from collections.abc import Sequence
from math import ceil, isqrt, sqrt

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..shared import global_position, materialise, maybe_broadcast, position_within


def set_size(n: int, p: int) -> tuple[int, int]:
    """(number of sets, metacells in a set): about sqrt(n/p) sets of about sqrt(p n)."""
    k = max(1, isqrt(n // p)) if p else 1
    return k, max(1, ceil(n / k))


def stripe(iv: DataFrame, p: int, how: str = "two_sort") -> DataFrame:
    """iv (mc_id, vmin, vmax, ...) with set_id, pos and disk.

    two_sort: by falling vmax into sets, each set by rising vmin, dealt in turn across
    set borders. Ablations: id (in turn by id), vmax and vmin (in turn by one order),
    slab (contiguous ids), hash (the first eight digits of the id's md5).
    """
    if how == "hash":
        digits = F.conv(F.substring(F.md5(F.col("mc_id").cast("string")), 1, 8), 16, 10).cast("long")
        return iv.select(*iv.columns, F.lit(0).cast("long").alias("set_id"), F.lit(None).cast("long").alias("pos"), F.pmod(digits, F.lit(p)).cast("int").alias("disk"))
    order = {"two_sort": [F.desc("vmax"), F.col("vmin"), F.col("mc_id")], "vmax": [F.desc("vmax"), F.col("vmin"), F.col("mc_id")], "vmin": [F.col("vmin"), F.desc("vmax"), F.col("mc_id")], "id": [F.col("mc_id")], "slab": [F.col("mc_id")]}[how]
    at = global_position(iv, order, "__first")
    n = at.count()
    if how == "two_sort":
        _, size = set_size(n, p)
        at = at.withColumn("set_id", F.expr(f"__first div {size}"))
        inside = F.row_number().over(Window.partitionBy("set_id").orderBy("vmin", F.desc("vmax"), "mc_id")) - 1
        at = at.withColumn("pos", (F.col("set_id") * size + inside).cast("long"))
        disk = F.pmod("pos", F.lit(p))
    else:
        at = at.withColumn("set_id", F.lit(0).cast("long")).withColumn("pos", F.col("__first"))
        disk = F.expr(f"pos * {p} div {max(1, n)}") if how == "slab" else F.pmod("pos", F.lit(p))
    return at.withColumn("disk", disk.cast("int")).drop("__first")


def stripe_steps(iv: DataFrame, p: int, by: Sequence[str] = ("step",)) -> DataFrame:
    """two_sort inside each step: the first order is one of the whole table, step by step; windows are bounded by a set."""
    d = materialise(position_within(iv, by, [F.desc("vmax"), F.col("vmin"), F.col("mc_id")], "__first"), "first")
    n = d.groupBy(*by).agg(F.count(F.lit(1)).alias("__n"))
    d = d.join(maybe_broadcast(n), list(by))
    d = d.withColumn("__k", F.greatest(F.lit(1), F.floor(F.sqrt(F.expr(f"__n div {p}"))))).withColumn("__s", F.ceil(F.col("__n") / F.col("__k")))
    d = d.withColumn("set_id", F.expr("__first div __s"))
    inside = F.row_number().over(Window.partitionBy(*by, "set_id").orderBy("vmin", F.desc("vmax"), "mc_id")) - 1
    d = d.withColumn("pos", (F.col("set_id") * F.col("__s") + inside).cast("long"))
    return d.withColumn("disk", F.pmod("pos", F.lit(p)).cast("int")).drop("__n", "__first", "__k", "__s")


def balance_bound(n: int, p: int) -> float:
    """The stated bound on the spread of active metacells: 2 sqrt(n/p)."""
    return 2 * sqrt(n / p)


def balance_bound_exact(n: int, p: int) -> int:
    """With whole sets: one for each full set, and a disk's part of the last one."""
    k, size = set_size(n, p)
    return k - 1 + ceil(size / p)


def balance(striped: DataFrame, lams: DataFrame, p: int) -> DataFrame:
    """(lam, active, avg, max_diff): empty disks count as 0."""
    hit = striped.join(F.broadcast(lams), (F.col("vmin") <= F.col("lam")) & (F.col("lam") <= F.col("vmax")))
    per = hit.groupBy("lam", "disk").agg(F.count(F.lit(1)).alias("n"))
    got = per.groupBy("lam").agg(F.sum("n").alias("active"), F.max("n").alias("most"), F.when(F.count(F.lit(1)) < p, 0).otherwise(F.min("n")).alias("least"))
    out = lams.join(got, "lam", "left").na.fill(0, ["active", "most", "least"])
    return out.select("lam", "active", F.round(F.col("active") / p, 4).alias("avg"), (F.col("most") - F.col("least")).alias("max_diff"))
