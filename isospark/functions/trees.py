"""Arithmetic of the search tree over ranks 1..n, as columns, plain Python and SQL functions.

The tree is never stored: the key at level k is an odd multiple of 2**k, its children
are the odd multiples of 2**(k-1) next to it.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def level_of(lo: Column, hi: Column) -> Column:
    """Level of the shallowest key inside [lo, hi]: the highest bit in which lo - 1 and hi differ."""
    return (F.length(F.bin((lo - 1).bitwiseXOR(hi))) - 1).cast("int")


def node_of(lo: Column, hi: Column) -> Column:
    k = level_of(lo, hi)
    return F.call_function("shiftleft", F.call_function("shiftright", hi, k), k).cast("long")


def height(n: int) -> int:
    return n.bit_length()


def centre_shift(n: int) -> int:
    """What to add to all ranks so that the median value sits at the root."""
    return ((1 << height(n)) - 1 - n) // 2


def path(q: int, top: int, exact: bool = False) -> list[tuple[int, int, str]]:
    """(level, node, side) of the nodes that a value with q keys at or below it passes, root first.

    side: right (the value is at or above the key: case 1), left (below it: case 2), or
    here, if `exact` says that the value equals key q: nothing below can hold it.
    """
    out = []
    for k in range(top - 1, -1, -1):
        node = ((q >> (k + 1)) << (k + 1)) + (1 << k)
        out.append((k, node, "here" if exact and node == q else "right" if node <= q else "left"))
        if out[-1][2] == "here":
            break
    return out


def zorder_key(x: Column, y: Column, z: Column, bits: int = 10) -> Column:
    """Interleaved bits of three coordinates: near cells get near keys."""
    out = F.lit(0).cast("long")
    for i in range(bits):
        for j, c in enumerate((x, y, z)):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(c.cast("long"), i).bitwiseAND(F.lit(1)), 3 * i + j))
    return out


def register_sql(spark: SparkSession) -> None:
    """iso_level(lo, hi) and iso_node(lo, hi) as SQL functions, iso_path(q, height) as a table function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION iso_level(lo BIGINT, hi BIGINT) RETURNS INT RETURN CAST(length(bin((lo - 1) ^ hi)) - 1 AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION iso_node(lo BIGINT, hi BIGINT) RETURNS BIGINT RETURN shiftleft(shiftright(hi, length(bin((lo - 1) ^ hi)) - 1), length(bin((lo - 1) ^ hi)) - 1)")
    from pyspark.sql.functions import udtf

    class IsoPath:
        def eval(self, q: int, top: int) -> Iterator[tuple[int, int, str]]:
            for k in range(top - 1, -1, -1):
                node = ((q >> (k + 1)) << (k + 1)) + (1 << k)
                yield k, node, "right" if node <= q else "left"

    spark.udtf.register("iso_path", udtf(IsoPath, returnType="level int, node bigint, side string"))
