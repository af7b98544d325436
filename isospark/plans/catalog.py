"""All registered queries of the engine: name -> builder, name -> DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.compact_index import build_compact_index
from ..operators.stab import active_metacells
from . import around, workloads  # noqa: F401  around registers its queries on import
from .workloads import kept


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks that hold quantity 25, looked up through the compact index."""
    return active_metacells(build_compact_index(kept(spark, sf_dir, "order_qty")), 25).select("mc_id", F.col("vmin"), "vmax", "pos")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(workloads.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(workloads.ORACLES)
