"""Case tables of cells, computed from the geometry of a cube and of a tetrahedron.

Corners of a cell are numbered by bits (x, y, z). A corner is inside if its value is at
or above the isovalue. On each face, walked with the same turn as seen from outside, the
crossing that enters the inside is joined to the next crossing; the neighbour cell walks
the shared face the other way and finds the same joints, so surfaces have no cracks.
"""

from __future__ import annotations

from functools import lru_cache
from itertools import permutations

from pyspark.sql import DataFrame, SparkSession

CORNERS = [(i & 1, i >> 1 & 1, i >> 2 & 1) for i in range(8)]
#: Edges as corner pairs, lower corner first.
EDGES = [(a, a | 1 << axis) for axis in range(3) for a in range(8) if not a >> axis & 1]
_EDGE_OF = {frozenset(e): i for i, e in enumerate(EDGES)}


def _faces() -> list[list[int]]:
    """Corners of each face in order, turning the same way seen from outside."""
    out = []
    for axis in range(3):
        u, w = (axis + 1) % 3, (axis + 2) % 3
        for top in (0, 1):
            ring = [(0, 0), (1, 0), (1, 1), (0, 1)]
            face = [top << axis | a << u | b << w for a, b in ring]
            out.append(face if top else face[::-1])
    return out


def _loops(case: int) -> list[list[int]]:
    """Closed loops of crossed edges."""
    inside = lambda c: case >> c & 1
    follow: dict[int, int] = {}
    for face in _faces():
        crossed = []
        for a, b in zip(face, face[1:] + face[:1]):
            if inside(a) != inside(b):
                crossed.append((_EDGE_OF[frozenset((a, b))], inside(b)))
        for i, (edge, enters) in enumerate(crossed):
            if enters:
                follow[edge] = crossed[(i + 1) % len(crossed)][0]
    loops, left = [], set(follow)
    while left:
        at = min(left)
        loop = []
        while at in left:
            left.discard(at)
            loop.append(at)
            at = follow[at]
        loops.append(loop)
    return loops


@lru_cache(maxsize=1)
def cube_cases() -> tuple[tuple[tuple[int, int, int], ...], ...]:
    """Triangles (edge numbers) of each of the 256 cases, turned so that enclosed volume is positive."""
    fan = lambda loop: [(loop[0], a, b) for a, b in zip(loop[1:], loop[2:])]
    return tuple(tuple(t for loop in _loops(case) for t in fan(loop)) for case in range(256))


#: The six tetrahedra of a cube around the diagonal 0-7, each with positive orientation.
def cube_tetrahedra() -> list[tuple[int, int, int, int]]:
    out = []
    for order in permutations(range(3)):
        a, b = 1 << order[0], 1 << order[0] | 1 << order[1]
        even = order in ((0, 1, 2), (1, 2, 0), (2, 0, 1))
        out.append((0, a, b, 7) if even else (0, b, a, 7))
    return out


TET_EDGES = [(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)]


@lru_cache(maxsize=1)
def tet_cases() -> tuple[tuple[tuple[int, int, int], ...], ...]:
    """Triangles of each of the 16 cases of a positively oriented tetrahedron."""
    edge = {frozenset(e): i for i, e in enumerate(TET_EDGES)}
    out = []
    for case in range(16):
        inn = [c for c in range(4) if case >> c & 1]
        off = [c for c in range(4) if not case >> c & 1]
        tris: list[tuple[int, int, int]] = []
        if len(inn) == 1 or len(off) == 1:
            tip = inn[0] if len(inn) == 1 else off[0]
            rest = [c for c in range(4) if c != tip]
            tris = [tuple(edge[frozenset((tip, c))] for c in rest)]
            # odd tips turn the other way; a tip outside turns once more
            if (tip % 2 == 1) != (len(off) == 1):
                tris = [t[::-1] for t in tris]
        elif len(inn) == 2:
            a, b = inn
            c, d = off
            quad = [edge[frozenset(p)] for p in ((a, c), (b, c), (b, d), (a, d))]
            tris = [(quad[0], quad[1], quad[2]), (quad[0], quad[2], quad[3])]
            sign = sum(1 for i in range(4) for j in range(i) if [a, b, c, d][j] > [a, b, c, d][i]) % 2
            if not sign:
                tris = [t[::-1] for t in tris]
        out.append(tuple(tris))
    return tuple(out)


def case_table(spark: SparkSession, kind: str = "cube") -> DataFrame:
    """case, tris array<struct<a, b, c>>: 256 or 16 rows."""
    cases = cube_cases() if kind == "cube" else tet_cases()
    return spark.createDataFrame([(i, [tuple(t) for t in tris]) for i, tris in enumerate(cases)], "case int, tris array<struct<a:int,b:int,c:int>>")
