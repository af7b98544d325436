"""Baseline: the standard binary interval tree, every interval in two sorted lists of its node."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shared import position_within
from .compact_index import CompactIndex
from .stab import path_nodes


@dataclass
class TwoListTree:
    left: DataFrame  # node, place, vmin, mc_id by rising vmin
    right: DataFrame  # node, place, vmax, mc_id by falling vmax
    index: CompactIndex  # gives nodes and splits


def build_two_list_tree(index: CompactIndex) -> TwoListTree:
    """The nodes of an index, with both lists at each of them."""
    p = index.placed.select("mc_id", "vmin", "vmax", "level", "node")
    rise = position_within(p, ["node"], [F.col("vmin"), F.col("vmax"), F.col("mc_id")], "place")
    fall = position_within(p, ["node"], [F.desc("vmax"), F.col("vmin"), F.col("mc_id")], "place")
    return TwoListTree(rise.select("node", "level", "place", "vmin", "mc_id"), fall.select("node", "level", "place", "vmax", "mc_id"), index)


def stab_two_list(tree: TwoListTree, lam) -> DataFrame:
    """mc_id of active intervals: a prefix of one list at each node of the path."""
    right, left = path_nodes(tree.index, lam)
    a = tree.right.where(F.col("node").isin(right) & (F.col("vmax") >= lam)).select("mc_id")
    b = tree.left.where(F.col("node").isin(left) & (F.col("vmin") <= lam)).select("mc_id")
    return a.unionByName(b)


def two_list_bytes(intervals: int, scalar: int, pointer: int = 4) -> int:
    """Each interval twice, an entry being two scalars and a pointer."""
    return 2 * intervals * (2 * scalar + pointer)
