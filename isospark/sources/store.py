"""The metacell store: Parquet by step and disk, sorted by position, and its index beside it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators.compact_index import CompactIndex


def write_store(placed: DataFrame, path: str, rows_per_file: int = 2_000_000) -> None:
    """placed (with pos; step and disk where they exist): sorted files whose statistics let a range of pos skip row groups."""
    by = [c for c in ("step", "disk") if c in placed.columns]
    sort = [*by, "pos"]
    # by ranges of positions: a disk of any length is written by many tasks, each a stretch of it
    w = placed.repartitionByRange(*sort).sortWithinPartitions(*sort).write.mode("overwrite").option("maxRecordsPerFile", rows_per_file).option("parquet.page.write-checksum.enabled", "false")
    (w.partitionBy(*by) if by else w).parquet(path)


def read_store(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def write_index(index: CompactIndex, path: str) -> None:
    for name in ("endpoints", "bricks", "nodes"):
        getattr(index, name).write.mode("overwrite").parquet(f"{path}/{name}")


def read_index(spark: SparkSession, path: str, store: DataFrame, variant: str = "static") -> CompactIndex:
    ends = spark.read.parquet(f"{path}/endpoints")
    return CompactIndex(ends, store, spark.read.parquet(f"{path}/bricks"), spark.read.parquet(f"{path}/nodes"), variant, 0 if "step" in ends.columns else ends.count(), 0)
