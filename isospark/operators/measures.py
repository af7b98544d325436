"""Costs: block transfers, read amplification, phase times, rates, trends."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class IoModel:
    """Records of a fixed length, one after the other, read in blocks of block_bytes."""

    block_bytes: int = 8192
    record_bytes: int = 734

    def scan_blocks(self, n: int) -> int:
        return -(-n * self.record_bytes // self.block_bytes)


def io_blocks(runs: DataFrame, model: IoModel) -> DataFrame:
    """One row: blocks. Distinct blocks under all runs, since neighbouring runs may share one."""
    first = F.expr(f"(start_pos * {model.record_bytes}) div {model.block_bytes}")
    last = F.expr(f"((start_pos + n_mc) * {model.record_bytes} - 1) div {model.block_bytes}")
    return runs.where("n_mc > 0").select(F.explode(F.sequence(first, last)).alias("b")).agg(F.count_distinct("b").alias("blocks"))


def read_runs(index, lam) -> DataFrame:
    """start_pos, n_mc of what is really read: in case 2 the active prefix and one record beyond it, if the brick goes on."""
    from .stab import path_nodes

    right, left = path_nodes(index, lam)
    one = index.bricks.where(F.col("node").isin(right) & (F.col("vmax") >= lam)).groupBy("node").agg(F.min("start_pos").alias("start_pos"), F.sum("n_mc").alias("n_mc")).select("start_pos", "n_mc")
    hit = index.placed.where(F.col("node").isin(left) & (F.col("vmin") <= lam)).groupBy("node", "vmax").agg(F.count(F.lit(1)).alias("k"))
    two = index.bricks.where(F.col("node").isin(left)).join(hit, ["node", "vmax"]).select("start_pos", F.least(F.col("k") + 1, F.col("n_mc")).alias("n_mc"))
    return one.unionByName(two)


def fetch_report(index, lam) -> DataFrame:
    """One row: runs, rows_read, rows_active."""
    from .stab import active_metacells

    r = read_runs(index, lam).agg(F.count(F.lit(1)).alias("runs"), F.coalesce(F.sum("n_mc"), F.lit(0)).alias("rows_read"))
    return r.join(active_metacells(index, lam).agg(F.count(F.lit(1)).alias("rows_active")))


@dataclass
class PhaseTimer:
    """Seconds of retrieval, triangulation, rendering and the whole; the rest is compositing."""

    seconds: dict[str, float] = field(default_factory=dict)

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began

    @staticmethod
    def close(df: DataFrame) -> None:
        """Run a phase to its end without keeping rows."""
        df.write.format("noop").mode("overwrite").save()

    def total(self) -> float:
        return sum(self.seconds.values())


def rates(seconds: float, triangles: int, active: int, bytes_read: int, serial_seconds: float | None = None, p: int = 1) -> dict[str, float]:
    """Mtri/s, MB/s, triangles a metacell, speedup and efficiency."""
    out = {"mtri_s": triangles / seconds / 1e6, "mb_s": bytes_read / seconds / 1e6, "tri_per_metacell": triangles / max(1, active)}
    if serial_seconds:
        out |= {"speedup": serial_seconds / seconds, "efficiency": serial_seconds / seconds / p}
    return out


def linearity(report: DataFrame, x: str, y: str) -> DataFrame:
    """One row: correlation and slope of y on x, rounded."""
    return report.agg(F.round(F.corr(x, y), 6).alias("correlation"), F.round(F.regr_slope(y, x), 6).alias("slope"))


def surface_exponent(report: DataFrame, n: str = "n", active: str = "active") -> DataFrame:
    """One row: slope of ln(active) on ln(n); about 2/3 where a surface cuts a volume."""
    d = report.where(F.col(active) > 0)
    return d.agg(F.round(F.regr_slope(F.log(F.col(active).cast("double")), F.log(F.col(n).cast("double"))), 4).alias("exponent"))
