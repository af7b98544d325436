"""Tables that driver and executors share, and positions without one-partition windows."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Sequence
from itertools import accumulate

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

_LOCAL: dict[str, str] = {}
#: Up to this many rows a table of ours is broadcast without asking the optimizer.
SMALL = 65_536


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; only in one local JVM a temporary folder stands in for it."""
    base = spark.conf.get("spark.checkpoint.dir", "") or ""
    if not base:
        at = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = at.get() if at.isDefined() else ""
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return _LOCAL.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="isospark-"))


def materialise(df: DataFrame, tag: str = "t") -> DataFrame:
    """Write once, read back: cuts the lineage and survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def global_position(df: DataFrame, order: list[Column], name: str = "pos", parts: int | None = None) -> DataFrame:
    """df with its 0-based place in a total order.

    A range partition and a local sort give every row its place inside its partition
    (the low bits of monotonically_increasing_id). The counts of the partitions, one
    number each, come to the driver and turn into offsets. No row meets all others in
    one task, and the written table fixes the split that both passes see.
    """
    spark = df.sparkSession
    n = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranged = df.repartitionByRange(n, *order).sortWithinPartitions(*order)
    ranged = materialise(ranged.withColumn("__at", F.monotonically_increasing_id()), "ranged")
    part = F.shiftright("__at", 33)
    counts = sorted((r[0], r[1]) for r in ranged.groupBy(part).count().collect())
    offsets = dict(zip([p for p, _ in counts], accumulate([c for _, c in counts], initial=0)))
    table = F.create_map(*[F.lit(x) for p, o in offsets.items() for x in (p, o)]) if offsets else F.create_map(F.lit(0), F.lit(0)).cast("map<bigint,bigint>")
    inside = F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    return ranged.withColumn(name, (F.element_at(table.cast("map<bigint,bigint>"), part) + inside).cast("long")).drop("__at")


def position_within(df: DataFrame, by: Sequence[str], order: list[Column], name: str = "pos") -> DataFrame:
    """df with its 0-based place in the order of its own group of `by` columns.

    Groups follow one another in a total order, so the place is the global one less that of the
    group's first row: a group as large as the whole table is still dealt over all tasks.
    """
    if not by:
        return global_position(df, order, name)
    at = materialise(global_position(df, [*map(F.col, by), *order], "__place"), "placed")
    first = at.groupBy(*by).agg(F.min("__place").alias("__begin"))
    return at.join(maybe_broadcast(first), list(by)).withColumn(name, F.col("__place") - F.col("__begin")).drop("__place", "__begin")


def running_totals(df: DataFrame, order: list[Column], totals: dict[str, str], parts: int | None = None) -> DataFrame:
    """df with running sums over a total order: totals maps a new name to the column that is summed.

    A range partition fixes who stands before whom; the sums of the partitions (one row
    each, on the driver) are the offsets, and windows stay inside a partition.
    """
    n = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = materialise(df.repartitionByRange(n, *order).withColumn("__part", F.spark_partition_id()), "ranged")
    sums = sorted(tuple(r) for r in ranged.groupBy("__part").agg(*[F.sum(v) for v in totals.values()]).collect())
    out = ranged
    for i, (name, value) in enumerate(totals.items(), 1):
        before = dict(zip([r[0] for r in sums], accumulate([r[i] or 0 for r in sums], initial=0)))
        table = F.create_map(*[F.lit(x) for p, o in before.items() for x in (p, o)]) if before else F.create_map(F.lit(0), F.lit(0))
        along = Window.partitionBy("__part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
        out = out.withColumn(name, (F.sum(value).over(along) + F.element_at(table, F.col("__part"))).cast("long"))
    return out.drop("__part")


def maybe_broadcast(df: DataFrame, rows: int | None = None) -> DataFrame:
    """broadcast(df) if a count says that it is small, else df as it is."""
    n = df.limit(SMALL + 1).count() if rows is None else rows
    return F.broadcast(df) if n <= SMALL else df
