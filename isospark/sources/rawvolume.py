"""Headerless volumes of 1, 2 or 4-byte integers, x fastest, as a Spark data source.

    spark.dataSource.register(RawVolume)
    spark.read.format("rawvolume").option("path", p).option("nx", 65)... .load()

A partition is a slab of whole block layers with one halo plane, so that every block of
a slab has all its vertices in one task. The options zmin and zmax limit the planes that
are read; "rawvolume_pushdown" takes the limits from filters on z.
The file has to be reachable by executors under its path.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

_KINDS = {1: "u1", 2: "<i2", 4: "<i4"}


@dataclass
class Slab(InputPartition):
    slab: int
    z0: int
    z1: int


class RawVolume(DataSource):
    @classmethod
    def name(cls) -> str:
        return "rawvolume"

    def schema(self) -> str:
        return "step int, slab int, x int, y int, z int, v long"

    def reader(self, schema):
        return RawVolumeReader(self.options)


class RawVolumePushdown(RawVolume):
    """The same with filters on z pushed to the slabs; needs spark.sql.python.filterPushdown.enabled."""

    @classmethod
    def name(cls) -> str:
        return "rawvolume_pushdown"

    def reader(self, schema):
        return PushdownReader(self.options)


class RawVolumeReader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"].removeprefix("file://")
        self.nx, self.ny, self.nz = (int(options[k]) for k in ("nx", "ny", "nz"))
        self.width, self.step = int(options.get("width", 1)), int(options.get("step", 0))
        self.layer = int(options.get("side", 8)) * int(options.get("layers", 1))
        self.halo = options.get("halo", "true") == "true"
        self.low, self.high = int(options.get("zmin", 0)), int(options.get("zmax", self.nz - 1))

    def partitions(self):
        out, z, n = [], 0, 0
        while z < self.nz - (1 if self.halo else 0) or not out:
            end = min(self.nz - 1, z + self.layer if self.halo else z + self.layer - 1)
            a, b = max(z, self.low), min(end, self.high)
            if a <= b:
                out.append(Slab(n, a, b))
            z, n = z + self.layer, n + 1
        return out or [Slab(0, 1, 0)]

    def read(self, part):
        import numpy as np
        import pyarrow as pa

        plane = self.nx * self.ny
        with open(self.path, "rb") as f:
            for z in range(part.z0, part.z1 + 1):
                f.seek(z * plane * self.width)
                v = np.frombuffer(f.read(plane * self.width), _KINDS[self.width]).astype(np.int64)
                y, x = np.divmod(np.arange(plane, dtype=np.int32), self.nx)
                full = lambda k: pa.array(np.full(plane, k, dtype=np.int32))
                yield pa.RecordBatch.from_arrays([full(self.step), full(part.slab), pa.array(x.astype(np.int32)), pa.array(y.astype(np.int32)), full(z), pa.array(v)], names=["step", "slab", "x", "y", "z", "v"])


class PushdownReader(RawVolumeReader):
    def pushFilters(self, filters):
        for f in filters:
            if getattr(f, "attribute", None) == ("z",) and isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)):
                v = f.value
                if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual)):
                    self.low = max(self.low, v + isinstance(f, GreaterThan))
                if isinstance(f, (EqualTo, LessThan, LessThanOrEqual)):
                    self.high = min(self.high, v - isinstance(f, LessThan))
            yield f  # planes are skipped here, the exact test stays with Spark


def write_rawvolume(path: str, values, width: int) -> None:
    """values: integers, x fastest."""
    import numpy as np

    np.asarray(values).astype(_KINDS[width]).tofile(path)
