"""Time-varying fields: one index for each step, kept together in tables keyed by step."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shared import SMALL
from .compact_index import CompactIndex, build_compact_index
from .spanspace import active_for
from .stab import active_metacells


def build_step_indexes(iv: DataFrame) -> CompactIndex:
    """iv (step, mc_id, vmin, vmax): every relation of the index led by step."""
    return build_compact_index(iv, by=("step",))


def build_local_indexes(striped: DataFrame, scope: str = "local") -> CompactIndex:
    """One index for each disk (and step): over its own endpoints, or over those of all disks (scope global)."""
    by = tuple(c for c in ("step", "disk") if c in striped.columns)
    if scope == "local":
        return build_compact_index(striped.drop("pos", "set_id"), by=by)
    from .compact_index import assign_nodes, bricks_of, nodes_of, place
    from .spanspace import endpoints

    step = tuple(c for c in by if c == "step")
    iv = striped.drop("pos", "set_id")
    ends = endpoints(iv, step)
    placed = place(assign_nodes(iv, ends, step), by)
    bricks = bricks_of(placed, by)
    splits = ends.select(*step, F.col("rank").alias("node"), F.col("v").alias("split"))
    return CompactIndex(ends, placed, bricks, nodes_of(bricks, splits, step), "static", 0)


def group_size(index: CompactIndex, keys: dict[str, int]) -> int:
    """Endpoints of one group: the sizes of all are fetched once if they are few, else counted where they are."""
    by = [k for k in keys if k in index.endpoints.columns]
    table = index.endpoints.groupBy(*by).count() if by else index.endpoints.groupBy().count()
    at = tuple(keys[k] for k in by)
    if ("sizes", *by) not in index.known:
        some = table.limit(SMALL + 1).collect()
        index.known["sizes", *by] = {tuple(r)[:-1]: r["count"] for r in some} if len(some) <= SMALL else None
    sizes = index.known["sizes", *by]
    if sizes is None:
        row = table.where(" and ".join(f"{k} = {v}" for k, v in zip(by, at))).first()
        return row["count"] if row else 0
    return sizes.get(at, 0)


def at_group(index: CompactIndex, **keys: int) -> CompactIndex:
    """The index of one step (and disk): filters that reach the partitions of the store."""
    test = lambda d: d.where(" and ".join(f"{k} = {v}" for k, v in keys.items() if k in d.columns) or "true")
    return CompactIndex(test(index.endpoints), test(index.placed), test(index.bricks), test(index.nodes), index.variant, group_size(index, keys), 0)


def active_at(index: CompactIndex, step: int, lam, strict: bool = False) -> DataFrame:
    return active_metacells(at_group(index, step=step), lam, strict)


def sweep(iv: DataFrame, steps: Sequence[int], lam) -> DataFrame:
    """step, active: the same isovalue over chosen steps."""
    hit = iv.where(F.col("step").isin(list(steps)) & (F.col("vmin") <= lam) & (F.col("vmax") >= lam))
    return hit.groupBy("step").agg(F.count(F.lit(1)).alias("active"))


def explore(iv: DataFrame, steps: Sequence[int], lams: DataFrame) -> DataFrame:
    """(step, lam, active) over a grid of both."""
    return active_for(iv.where(F.col("step").isin(list(steps))), lams).groupBy("step", "lam").agg(F.count(F.lit(1)).alias("active"))
