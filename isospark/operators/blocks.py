"""Metacells: blocks of neighbouring cells with the interval of their values."""

from __future__ import annotations

import struct
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class GridSpec:
    """Vertices of a structured grid, cells on a block's side, scalar type (long or double)."""

    nx: int
    ny: int
    nz: int
    side: int = 8
    scalar: str = "long"

    def blocks(self) -> tuple[int, int, int]:
        return tuple(max(1, -(-(n - 1) // self.side)) for n in (self.nx, self.ny, self.nz))


def finite(v: Column) -> Column:
    """Null and NaN vertices take no part in intervals."""
    return v.isNotNull() & ~F.isnan(v.cast("double"))


def cut_metacells(volume: DataFrame, spec: GridSpec, by: tuple[str, ...] = ("step",)) -> DataFrame:
    """volume (by, x, y, z, v) -> by, mc_id, bx, by_, bz, lx, ly, lz, vmin, vmax, values.

    A vertex on the face between two blocks goes to both, so that no block needs its
    neighbours later. Values lie x fastest; a vertex that is missing stays null.
    """
    by = tuple(c for c in by if c in volume.columns)
    s, (nbx, nby, nbz) = spec.side, spec.blocks()
    d = volume
    for axis, n in (("x", nbx), ("y", nby), ("z", nbz)):
        at = F.col(axis)
        own = F.filter(F.array(F.floor(at / s), F.when((at % s == 0), F.floor(at / s) - 1)), lambda b: b.isNotNull() & (b >= 0) & (b < n))  # noqa: B023
        d = d.withColumn(f"b{axis}", F.explode(own)).withColumn(f"b{axis}", F.col(f"b{axis}").cast("int"))
    size = lambda b, n: F.least(F.lit(s), F.lit(n - 1) - b * s) + 1
    d = d.withColumn("lx", size(F.col("bx"), spec.nx)).withColumn("ly", size(F.col("by"), spec.ny)).withColumn("lz", size(F.col("bz"), spec.nz))
    local = (F.col("x") - F.col("bx") * s) + F.col("lx") * ((F.col("y") - F.col("by") * s) + F.col("ly") * (F.col("z") - F.col("bz") * s))
    v = F.when(finite(F.col("v")), F.col("v"))
    g = d.groupBy(*by, "bx", "by", "bz").agg(F.max("lx").alias("lx"), F.max("ly").alias("ly"), F.max("lz").alias("lz"), F.min(v).alias("vmin"), F.max(v).alias("vmax"), F.array_sort(F.collect_list(F.struct(local.cast("int").alias("k"), v.alias("v")))).alias("s"))
    mc = (F.col("bx") + nbx * (F.col("by") + nby * F.col("bz"))).cast("long")
    # A full block is its sorted vertices. Else vertices given twice count once (the larger value), and nulls fill the gaps.
    n = F.col("lx") * F.col("ly") * F.col("lz")
    full = (F.size("s") == n) & F.forall(F.transform("s", lambda p, i: p["k"] == i), lambda same: same)
    kind = f"array<{volume.schema['v'].dataType.simpleString()}>"
    nulls = lambda k: F.array_repeat(F.lit(None), k).cast(kind)
    single = F.filter("s", lambda p, i: (i == F.size("s") - 1) | (F.get("s", (i + 1).cast("int"))["k"] != p["k"]))
    before = lambda d, i: F.when(i == 0, -1).otherwise(F.get(d, (i - 1).cast("int"))["k"])
    filled = lambda d: F.flatten(F.concat(F.transform(d, lambda p, i: F.concat(nulls(p["k"] - before(d, i) - 1), F.array(p["v"]))), F.array(nulls(n - 1 - F.element_at(d, -1)["k"]))))
    values = F.when(full, F.transform("s", lambda p: p["v"])).otherwise(F.transform(F.array(single), filled)[0])
    return g.select(*by, mc.alias("mc_id"), "bx", "by", "bz", "lx", "ly", "lz", "vmin", "vmax", values.alias("values"))


def cut_raw(spark: SparkSession, path: str, spec: GridSpec, width: int = 1, step: int = 0, dtype: str | None = None, layers_per_task: int = 1) -> DataFrame:
    """Metacells straight from a headerless volume (x fastest), as cut_metacells gives them, constant blocks left out.

    Spark reads nothing but the file's length and deals out layers of blocks; a task maps its planes and the one
    behind them and cuts its blocks in numpy. No vertex becomes a row and nothing is shuffled.
    path: a file that all executors reach under this name. dtype: numpy's name if the scalar isn't an integer of `width` bytes.
    """
    kind = np.dtype(dtype) if dtype else np.dtype({1: "u1", 2: "<i2", 4: "<i4"}[width])
    whole = kind.kind in "iu"
    path = path.removeprefix("file://")
    nbx, nby, nbz = spec.blocks()
    scalar = "long" if whole else "double"
    tasks = -(-nbz // layers_per_task)

    def run(batches):
        planes = np.memmap(path, kind, "r", shape=(spec.nz, spec.ny, spec.nx))
        for batch in batches:
            for first in batch.column(0).to_pylist():
                for bz in range(first * layers_per_task, min(nbz, (first + 1) * layers_per_task)):
                    z0, z1 = bz * spec.side, min(spec.nz, (bz + 1) * spec.side + 1)
                    for by in range(nby):
                        y0, y1 = by * spec.side, min(spec.ny, (by + 1) * spec.side + 1)
                        yield from row_of_blocks(np.asarray(planes[z0:z1, y0:y1]), by, bz)

    def row_of_blocks(v: np.ndarray, by: int, bz: int):
        """The blocks along x: all full ones at once, a short last one by itself."""
        lz, ly, nx = v.shape
        full = max(0, (nx - 1) // spec.side)
        parts = [(0, full, spec.side + 1)] if full else []
        if full < nbx:
            parts.append((full, 1, nx - full * spec.side))
        for bx0, count, lx in parts:
            cut = np.lib.stride_tricks.sliding_window_view(v, lx, axis=2)[:, :, bx0 * spec.side :: spec.side][:, :, :count]
            rows = np.ascontiguousarray(cut.transpose(2, 0, 1, 3)).reshape(count, -1)
            rows = rows if whole else rows.astype(float)
            low, high = (rows.min(1), rows.max(1)) if whole else (np.fmin.reduce(rows, 1), np.fmax.reduce(rows, 1))
            keep = np.flatnonzero(low < high)
            if not len(keep):
                continue
            rows, low, high = rows[keep], low[keep], high[keep]
            bx = (bx0 + keep).astype(np.int32)
            same = lambda k: pa.array(np.full(len(keep), k, dtype=np.int32))
            flat = rows.ravel().astype(np.int64 if whole else float)
            values = pa.ListArray.from_arrays(pa.array(np.arange(len(keep) + 1, dtype=np.int32) * rows.shape[1]), pa.array(flat, from_pandas=not whole))
            number = bx.astype(np.int64) + nbx * (by + nby * bz)
            yield pa.RecordBatch.from_arrays(
                [same(step), pa.array(number), pa.array(bx), same(by), same(bz), same(lx), same(ly), same(lz), pa.array(low.astype(flat.dtype)), pa.array(high.astype(flat.dtype)), values],
                names=["step", "mc_id", "bx", "by", "bz", "lx", "ly", "lz", "vmin", "vmax", "values"],
            )

    schema = f"step int, mc_id long, bx int, by int, bz int, lx int, ly int, lz int, vmin {scalar}, vmax {scalar}, values array<{scalar}>"
    return spark.range(0, tasks, 1, tasks).mapInArrow(run, schema)


def intervals_only(volume: DataFrame, spec: GridSpec, by: tuple[str, ...] = ("step",)) -> DataFrame:
    """by, mc_id, vmin, vmax, vertices: the same cut without gathering values (partial sums only)."""
    by = tuple(c for c in by if c in volume.columns)
    s, d, ids = spec.side, volume, []
    for axis, n in zip("xyz", spec.blocks()):
        at = F.col(axis)
        d = d.withColumn(f"b{axis}", F.explode(F.filter(F.array(F.floor(at / s), F.when(at % s == 0, F.floor(at / s) - 1)), lambda b: b.isNotNull() & (b >= 0) & (b < n))))  # noqa: B023
        ids.append(n)
    mc = F.col("bx") + ids[0] * (F.col("by") + ids[1] * F.col("bz"))
    v = F.when(finite(F.col("v")), F.col("v"))
    return d.groupBy(*by, mc.cast("long").alias("mc_id")).agg(F.min(v).alias("vmin"), F.max(v).alias("vmax"), F.count(F.lit(1)).alias("vertices"))


def with_interval(mc: DataFrame) -> DataFrame:
    """vmin and vmax from the values at hand."""
    fine = F.filter("values", finite)
    return mc.withColumn("vmin", F.array_min(fine)).withColumn("vmax", F.array_max(fine))


def drop_constant(iv: DataFrame) -> DataFrame:
    return iv.where(F.col("vmin") < F.col("vmax"))


def constant_share(iv: DataFrame) -> DataFrame:
    """kept, dropped: blocks with and without two different values."""
    return iv.agg(F.count(F.when(F.col("vmin") < F.col("vmax"), 1)).alias("kept"), F.count(F.when(F.col("vmin") == F.col("vmax"), 1)).alias("dropped"))


def record_bytes(side: int, scalar: int) -> int:
    """Length of a block's record: a four-byte id, all vertices, and the minimum."""
    return 4 + scalar * (side + 1) ** 3 + scalar


_CODES = {1: ("B", np.uint8), 2: ("h", np.dtype("<i2")), 4: ("i", np.dtype("<i4"))}


def encode_records(mc: DataFrame, width: int) -> DataFrame:
    """by columns, mc_id, record BINARY: id, minimum, values as little-endian integers of `width` bytes."""
    code, kind = _CODES[width]

    keep = [c for c in ("step", "mc_id", "vmin", "vmax", "lx", "ly", "lz") if c in mc.columns]
    d = mc.select(*keep, "values")

    def run(batches):
        for batch in batches:
            ids, lows = (batch.column(keep.index(c)).to_pylist() for c in ("mc_id", "vmin"))
            data = [struct.pack("<i" + code, int(i), int(m)) + np.asarray(v).astype(kind).tobytes() for i, m, v in zip(ids, lows, batch.column(len(keep)).to_pylist())]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(data, pa.binary())], names=[*keep, "record"])

    return d.mapInArrow(run, T.StructType([*d.schema.fields[:-1], T.StructField("record", T.BinaryType())]))


def decode_records(records: DataFrame, width: int) -> DataFrame:
    """The inverse: mc_id and values read from the record."""
    code, kind = _CODES[width]
    head = struct.calcsize("<i" + code)

    keep = [c for c in ("step", "vmax", "lx", "ly", "lz") if c in records.columns]
    d = records.select(*keep, "record")
    out = T.StructType([*d.schema.fields[:-1], T.StructField("mc_id", T.LongType()), T.StructField("vmin", T.LongType()), T.StructField("values", T.ArrayType(T.LongType()))])

    def run(batches):
        for batch in batches:
            data = batch.column(len(keep)).to_pylist()
            heads = [struct.unpack_from("<i" + code, r) for r in data]
            values = [np.frombuffer(r, kind, offset=head).astype(np.int64) for r in data]
            cols = [pa.array([h[0] for h in heads], pa.int64()), pa.array([h[1] for h in heads], pa.int64()), pa.array(values, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *cols], names=[*keep, "mc_id", "vmin", "values"])

    return d.mapInArrow(run, out)


def cluster_cells(cells: DataFrame, key: Column, by: tuple[str, ...] = ()) -> DataFrame:
    """Cells of an unstructured grid (cell_id, verts array<struct<vid, x, y, z, v>>) -> blocks by a key.

    Clusters are as large as the key makes them: choose keys (ids div n, Z-order prefixes) with bounded groups.
    """
    low = F.array_min(F.transform("verts", lambda p: F.when(finite(p["v"]), p["v"])))
    high = F.array_max(F.transform("verts", lambda p: F.when(finite(p["v"]), p["v"])))
    return cells.groupBy(*by, key.alias("mc_id")).agg(F.min(low).alias("vmin"), F.max(high).alias("vmax"), F.collect_list(F.struct("cell_id", "verts")).alias("cells"))


def downsample(volume: DataFrame, factor: int) -> DataFrame:
    """Every factor-th vertex along each axis."""
    kept = volume.where((F.col("x") % factor == 0) & (F.col("y") % factor == 0) & (F.col("z") % factor == 0))
    return kept.withColumns({a: (F.col(a) / factor).cast("int") for a in "xyz"})


def quantise(iv: DataFrame, bits: int, low, high) -> DataFrame:
    """Intervals on 2**bits steps of equal width, floor for vmin and ceil for vmax: nothing active is lost."""
    steps = (1 << bits) - 1
    scaled = lambda c: (F.col(c) - F.lit(low)) * steps / F.lit(high - low)
    return iv.withColumns({"vmin": F.floor(scaled("vmin")), "vmax": F.ceil(scaled("vmax"))})


def quantise_depth(iv: DataFrame, bits: int) -> DataFrame:
    """The same on steps that hold about equally many endpoints (approximate quantiles)."""
    m = (1 << bits) - 1
    row = iv.select(F.explode(F.array("vmin", "vmax")).alias("v")).agg(F.percentile_approx("v", [(i + 1) / (m + 1) for i in range(m)], 10_000).alias("q")).first()
    marks = F.array(*[F.lit(x) for x in sorted(set(row["q"] or ()))])
    return iv.withColumns({"vmin": F.size(F.filter(marks, lambda s: s <= F.col("vmin"))).cast("long"), "vmax": F.size(F.filter(marks, lambda s: s <= F.col("vmax"))).cast("long")})
