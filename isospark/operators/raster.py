"""Drawing triangles into sparse depth frames, and merging frames by depth (sort last)."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .mesh import shade


@dataclass(frozen=True)
class Camera:
    """Orthographic view along z: the window [x0, x1] x [y0, y1] of the grid on w x h pixels."""

    x0: float
    x1: float
    y0: float
    y1: float
    w: int
    h: int


PIXEL = ["depth", "shade", "mc_id", "cell", "tri"]


def fragments(mesh: DataFrame, cam: Camera) -> DataFrame:
    """disk, px, py and what each triangle shows there: pixel centres inside it, depth on its plane."""
    m = shade(mesh)
    m = m if "disk" in m.columns else m.withColumn("disk", F.lit(0))
    sx, sy = cam.w / (cam.x1 - cam.x0), cam.h / (cam.y1 - cam.y0)
    for k in range(3):
        m = m.withColumn(f"u{k}", (F.col(f"x{k}") - cam.x0) * sx - 0.5).withColumn(f"v{k}", (F.col(f"y{k}") - cam.y0) * sy - 0.5)
    low = lambda c, n: F.greatest(F.lit(0), F.ceil(F.least(*[F.col(f"{c}{k}") for k in range(3)])).cast("int"))
    high = lambda c, n: F.least(F.lit(n - 1), F.floor(F.greatest(*[F.col(f"{c}{k}") for k in range(3)])).cast("int"))
    m = m.withColumns({"pl": low("u", cam.w), "ph": high("u", cam.w), "ql": low("v", cam.h), "qh": high("v", cam.h)}).where("pl <= ph and ql <= qh")
    m = m.withColumn("px", F.explode(F.sequence("pl", "ph"))).withColumn("py", F.explode(F.sequence("ql", "qh")))
    side = lambda a, b: (F.col(f"u{b}") - F.col(f"u{a}")) * (F.col("py") - F.col(f"v{a}")) - (F.col(f"v{b}") - F.col(f"v{a}")) * (F.col("px") - F.col(f"u{a}"))
    m = m.withColumns({"w0": side(1, 2), "w1": side(2, 0), "w2": side(0, 1)}).withColumn("area", F.col("w0") + F.col("w1") + F.col("w2"))
    same = ((F.col("w0") >= 0) & (F.col("w1") >= 0) & (F.col("w2") >= 0)) | ((F.col("w0") <= 0) & (F.col("w1") <= 0) & (F.col("w2") <= 0))
    m = m.where((F.col("area") != 0) & same)
    depth = (F.col("w0") * F.col("z0") + F.col("w1") * F.col("z1") + F.col("w2") * F.col("z2")) / F.col("area")
    return m.select("disk", "px", "py", F.round(depth, 9).alias("depth"), "shade", "mc_id", "cell", "tri")


def front(table: pa.Table, keys: list[str]) -> pa.Table:
    """The front-most row for each key; ties by shade, block, cell, triangle."""
    cols = [table.column(c).to_numpy(zero_copy_only=False) for c in (*reversed(PIXEL), *reversed(keys))]
    order = np.lexsort(cols)
    new = np.zeros(len(order), dtype=bool)
    new[:1] = True
    for c in cols[-len(keys) :]:
        new[1:] |= np.diff(c[order]) != 0
    return table.take(pa.array(order[new]))


def local_nearest(df: DataFrame, keys: list[str], rows: int = 200_000) -> DataFrame:
    """A depth buffer in each task: what it holds is bounded by the frame, whatever the number of fragments."""
    d = df.select(*keys, *PIXEL)

    def run(batches):
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= rows:
                held = front(pa.Table.from_batches(held), keys).to_batches()
                n = min(sum(b.num_rows for b in held), rows // 2)
        if held:
            yield from front(pa.Table.from_batches(held), keys).to_batches()

    return d.mapInArrow(run, d.schema)


def nearest(df: DataFrame, keys: list[str]) -> DataFrame:
    """The front-most fragment for each key: local depth buffers, one exchange of their pixels, and buffers again."""
    return local_nearest(local_nearest(df, keys).repartition(*keys), keys)


def local_frames(mesh: DataFrame, cam: Camera) -> DataFrame:
    """Frames of what each task holds, by disk: narrow. A disk that lies in several tasks has several, which any merge joins."""
    return local_nearest(fragments(mesh, cam), ["disk", "px", "py"])


def render(mesh: DataFrame, cam: Camera) -> DataFrame:
    """One depth frame for each disk."""
    return nearest(fragments(mesh, cam), ["disk", "px", "py"])


def composite(frames: DataFrame) -> DataFrame:
    """One frame of all disks: what moves is pixels, not triangles."""
    return nearest(frames, ["px", "py"])


def tile_frames(frames: DataFrame, cam: Camera, tx: int = 2, ty: int = 2) -> DataFrame:
    """The same frame, dealt to the servers of a tiled wall: tile, px, py, ... A tile's pixels are in one partition."""
    tile = F.expr(f"py div {-(-cam.h // ty)}") * tx + F.expr(f"px div {-(-cam.w // tx)}")
    keys = ["tile", "px", "py"]
    return local_nearest(local_nearest(frames.withColumn("tile", tile.cast("int")), keys).repartition("tile"), keys)


def composite_tree(frames: DataFrame, disks: int, fanin: int = 2) -> DataFrame:
    """Merging in rounds, `fanin` frames at a time."""
    while disks > 1:
        frames = nearest(frames.withColumn("disk", F.expr(f"disk div {fanin}").cast("int")), ["disk", "px", "py"])
        disks = -(-disks // fanin)
    return frames.drop("disk")


def merge_bytes(p: int, w: int, h: int, pixel: int = 8) -> int:
    """Bytes that p full frames move; compare with 36 bytes (nine floats) a triangle."""
    return p * w * h * pixel
