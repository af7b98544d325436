"""Isovalue lookup: path, runs of bricks, fetch, cost in blocks."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.trees import height, path
from ..shared import SMALL
from .compact_index import CompactIndex

#: A fetch names at most so many position ranges; beyond that the node and value tests do alone.
MOST_RANGES = 64


def locate(index: CompactIndex, lam) -> tuple[int, bool]:
    """(endpoints at or below lam, whether lam is one): one aggregate over the dictionary."""
    if index.variant == "truncated":
        q = sum(c <= lam for c in index.splitters)
        return q, q > 0 and index.splitters[q - 1] == lam
    r = index.endpoints.where(F.col("v") <= lam).agg(F.count(F.lit(1)), F.max("v")).first()
    return r[0], r[1] is not None and r[1] == lam


def path_of(index: CompactIndex, lam) -> list[tuple[int, int, str]]:
    """(level, node, side) from the root; empty if lam lies outside all endpoints."""
    q, exact = locate(index, lam)
    if index.variant == "truncated":
        n = len(index.splitters)
        out = [x for x in path(q, height(n), exact) if x[1] <= n]
        return out if exact else [*out, (-1, -(q + 1), "here")]
    if q == 0 or (q == index.n and not exact):
        return []
    top = height(index.n + index.shift)
    return [x for x in path(q + index.shift, top, exact) if index.shift < x[1] <= index.n + index.shift]


class _Lookup:
    def __init__(self, table: DataFrame):
        self.table = table

    def get(self, node: int):
        row = self.table.where(F.col("node") == node).first()
        return row.split if row else None


def median_path(index: CompactIndex, lam) -> list[tuple[int, int, str]]:
    """The same for the adaptive tree, whose splits are stored: a filter on the node table, root to leaf."""
    if "splits" not in index.known:
        table = index.nodes.select("node", "split")
        some = table.limit(SMALL + 1).collect()
        # a long node table stays where it is: one small read a level
        index.known["splits"] = {r.node: r.split for r in some} if len(some) <= SMALL else _Lookup(table)
    known = index.known["splits"]
    out, node, depth = [], 1, 0
    while (split := known.get(node)) is not None:
        side = "here" if split == lam else "right" if split < lam else "left"
        out.append((-depth, node, side))
        if side == "here":
            break
        node, depth = 2 * node + (side == "right"), depth + 1
    return out


def path_nodes(index: CompactIndex, lam) -> tuple[list[int], list[int]]:
    """Nodes of case 1 (lam at or right of the split) and of case 2 (left of it)."""
    p = median_path(index, lam) if index.variant == "median" else path_of(index, lam)
    return [n for _, n, s in p if s != "left"], [n for _, n, s in p if s == "left"]


def plan_runs(index: CompactIndex, lam) -> DataFrame:
    """node, case_no, start_pos, n_mc: what is read, one run for a node in case 1, one for a brick in case 2."""
    right, left = path_nodes(index, lam)
    b = index.bricks
    if index.variant == "truncated":  # bricks are bins: both tests are needed, on every node
        hit = b.where(F.col("node").isin([*right, *left]) & (F.col("vmax") >= lam) & (F.col("min_vmin") <= lam))
        return hit.select("node", F.lit(2).alias("case_no"), "start_pos", "n_mc")
    one = b.where(F.col("node").isin(right) & (F.col("vmax") >= lam)).groupBy("node").agg(F.min("start_pos").alias("start_pos"), F.sum("n_mc").alias("n_mc"))
    two = b.where(F.col("node").isin(left) & (F.col("min_vmin") <= lam))
    return one.select("node", F.lit(1).alias("case_no"), "start_pos", "n_mc").unionByName(two.select("node", F.lit(2).alias("case_no"), "start_pos", "n_mc"))


def merged_ranges(runs: list[tuple[int, int]], gap: int = 0) -> list[tuple[int, int]]:
    """Sorted (first, last) positions; neighbours at most `gap` apart become one."""
    out: list[tuple[int, int]] = []
    for start, n in sorted(runs):
        if out and start <= out[-1][1] + 1 + gap:
            out[-1] = (out[-1][0], max(out[-1][1], start + n - 1))
        else:
            out.append((start, start + n - 1))
    return out


def fetch_filter(index: CompactIndex, lam, gap: int = 16) -> Column:
    """Node and value tests, and the position ranges where they are few: all of it reaches the scan."""
    right, left = path_nodes(index, lam)
    if index.variant == "truncated":
        test = F.col("node").isin([*right, *left]) & (F.col("vmin") <= lam) & (F.col("vmax") >= lam)
    else:
        test = (F.col("node").isin(right) & (F.col("vmax") >= lam)) | (F.col("node").isin(left) & (F.col("vmin") <= lam))
    runs = plan_runs(index, lam).select("start_pos", "n_mc").limit(16 * MOST_RANGES + 1).collect()
    if len(runs) > 16 * MOST_RANGES:
        return test
    ranges = merged_ranges([tuple(r) for r in runs], gap)
    if not ranges or len(ranges) > MOST_RANGES:
        return test if ranges else F.lit(False)
    return reduce(lambda a, b: a | b, [F.col("pos").between(a, b) for a, b in ranges]) & test


def active_metacells(index: CompactIndex, lam, strict: bool = False, store: DataFrame | None = None) -> DataFrame:
    """Rows of the store (default: the placed relation) that are active at lam."""
    rows = (index.placed if store is None else store).where(fetch_filter(index, lam))
    return rows.where((F.col("vmin") < lam) & (F.col("vmax") >= lam)) if strict else rows


def active_grouped(placed: DataFrame, lam, by: list[str]) -> DataFrame:
    """Every group's own index at once: the tests of both cases need no path where node ranks differ by group."""
    return placed.where((F.col("vmin") <= lam) & (F.col("vmax") >= lam)).select(*by, "mc_id", "vmin", "vmax")
