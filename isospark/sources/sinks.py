"""Meshes and frames as files for other programs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_mesh_text(mesh: DataFrame, path: str) -> None:
    """One line a triangle: its three points, nine numbers; a folder of text files."""
    cols = [F.round(F.col(f"{a}{k}"), 6).cast("string") for k in range(3) for a in "xyz"]
    mesh.select(F.concat_ws(" ", *cols).alias("value")).write.mode("overwrite").text(path)


def write_frame_image(frame: DataFrame, width: int, height: int, path: str) -> int:
    """A grey PGM picture; rows of the picture are put together on executors, so the driver holds pixels only. Returns pixels set."""
    rows = frame.groupBy("py").agg(F.map_from_entries(F.collect_list(F.struct("px", "shade"))).alias("m")).collect()
    picture = bytearray(width * height)
    n = 0
    for r in rows:
        for x, s in r["m"].items():
            picture[r["py"] * width + x] = max(1, s)
            n += 1
    with open(path, "wb") as f:
        f.write(b"P5 %d %d 255\n" % (width, height) + bytes(picture))
    return n
