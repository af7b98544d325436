"""From an isovalue to a picture: lookup, triangles, local frames, one merged frame."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shared import materialise
from . import mesh, raster
from .blocks import GridSpec
from .compact_index import CompactIndex
from .measures import PhaseTimer, rates
from .spanspace import active
from .stab import active_metacells

STAGES = ("active", "cells", "mesh", "frame")


def isosurface(store: DataFrame | CompactIndex, spec: GridSpec, lam, upto: str = "frame", cam: raster.Camera | None = None, p: int | None = None, engine: str = "arrow") -> DataFrame:
    """The result of one stage. store: metacells with values (and disk), or an index whose placed relation holds them.

    Every stage up to the local frames is narrow, with rows as the store holds them; the
    merge of frames is the only exchange. Rows without a disk are dealt to p of them by id (p: else unused).
    """
    if upto not in STAGES:
        raise ValueError(f"upto is one of {STAGES}")
    rows = active_metacells(store, lam, strict=True) if isinstance(store, CompactIndex) else active(store, lam, strict=True)
    if p and "disk" not in rows.columns:
        rows = rows.withColumn("disk", F.pmod("mc_id", F.lit(p)).cast("int"))
    if upto == "active":
        return rows
    if upto == "cells":
        return mesh.active_cells(rows, spec, lam)
    surface = mesh.triangulate(rows, spec, lam, engine)
    if upto == "mesh":
        return surface
    if cam is None:
        raise ValueError("a frame needs a camera")
    return raster.composite(raster.local_frames(surface, cam))


def timed_isosurface(store: DataFrame | CompactIndex, spec: GridSpec, lam, cam: raster.Camera, p: int | None = None, record_bytes: int = 734, serial_seconds: float | None = None) -> dict[str, float]:
    """Seconds of retrieval, triangulation, rendering and compositing, each phase run to its end on what the last one wrote, and the rates."""
    t = PhaseTimer()
    with t.phase("retrieval"):
        rows = materialise(isosurface(store, spec, lam, "active", p=p), "active")
    with t.phase("triangulation"):
        surface = materialise(mesh.triangulate(rows, spec, lam, "arrow"), "mesh")
    with t.phase("rendering"):
        frames = materialise(raster.local_frames(surface, cam), "frames")
    with t.phase("compositing"):
        t.close(raster.composite(frames))
    n = rows.count()
    return t.seconds | {"total": t.total(), "active": n, "triangles": surface.count()} | rates(t.total(), surface.count(), n, n * record_bytes, serial_seconds, p or 1)
