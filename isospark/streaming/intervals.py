"""Intervals of a stream of scalar events: windows, sessions, indexes of closed steps, alerts.

Each function has a batch twin with the same results on the same rows; late rows widen
an interval while the watermark allows it and are dropped after that.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.compact_index import build_compact_index


def _cents(events: DataFrame) -> DataFrame:
    return events.select(F.col("ts").cast("timestamp").alias("ts"), "event_id", "user_id", F.round(F.col("value") * 100).cast("long").alias("v"))


def window_intervals(events: DataFrame, window: str = "1 day", slide: str | None = None, delay: str | None = None) -> DataFrame:
    """start, user_id, vmin, vmax, n. With `delay` a streaming aggregate under a watermark; without it the batch twin."""
    d = _cents(events)
    d = d.withWatermark("ts", delay) if delay else d
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    g = d.groupBy(w.alias("w"), "user_id").agg(F.min("v").alias("vmin"), F.max("v").alias("vmax"), F.count(F.lit(1)).alias("n"))
    return g.select(F.col("w.start").alias("start"), "user_id", "vmin", "vmax", "n")


def session_intervals(events: DataFrame, gap: str = "6 hours", delay: str | None = None) -> DataFrame:
    """start, end, user_id, vmin, vmax, n for each session of a user."""
    d = _cents(events)
    d = d.withWatermark("ts", delay) if delay else d
    g = d.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.min("v").alias("vmin"), F.max("v").alias("vmax"), F.count(F.lit(1)).alias("n"))
    return g.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "vmin", "vmax", "n")


def stream_index(intervals: DataFrame, path: str, checkpoint: str, trigger: dict | None = None):
    """Append the bricks of each closed step: a micro-batch brings whole windows, and a step becomes an index of its own.

    The files of a batch carry its id, so that a batch which is run again replaces its own files.
    """

    def close(batch: DataFrame, batch_id: int) -> None:
        iv = batch.select(F.datediff("start", F.lit("2024-01-01")).alias("step"), F.col("user_id").alias("mc_id"), "vmin", "vmax").where("vmin < vmax")
        if not iv.isEmpty():
            build_compact_index(iv, by=("step",)).bricks.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return intervals.writeStream.outputMode("append").foreachBatch(close).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def watch(intervals: DataFrame, lams: DataFrame) -> DataFrame:
    """Rows (lam, ...) of intervals that hold a watched isovalue; the list is static and small."""
    return intervals.join(F.broadcast(lams), (F.col("vmin") <= F.col("lam")) & (F.col("lam") <= F.col("vmax")))


def distinct_events(events: DataFrame, delay: str = "1 day") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def running_extent(events: DataFrame, delay: str = "1 day", idle_ms: int = 86_400_000) -> DataFrame:
    """user_id, vmin, vmax, emitted only when a user's interval grows; the state goes when the watermark has passed a user by idle_ms."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        low, high = state.get if state.exists else (None, None)
        before = (low, high)
        for f in frames:
            if len(f):
                low = int(f["v"].min()) if low is None else min(low, int(f["v"].min()))
                high = int(f["v"].max()) if high is None else max(high, int(f["v"].max()))
        if (low, high) != before:
            state.update((low, high))
            yield pd.DataFrame({"user_id": [key[0]], "vmin": [low], "vmax": [high]})
        state.setTimeoutTimestamp(state.getCurrentWatermarkMs() + idle_ms)

    d = _cents(events).withWatermark("ts", delay)
    return d.groupBy("user_id").applyInPandasWithState(step, "user_id long, vmin long, vmax long", "low long, high long", "append", GroupStateTimeout.EventTimeTimeout)
