import pytest
from pyspark.sql import functions as F

from isospark.streaming import intervals as S


@pytest.fixture()
def stream(spark, sf, tmp_path):
    """events as files that arrive one after the other, in the order of their days."""
    d = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    src = tmp_path / "in"
    for k in range(3):
        d.where((F.dayofmonth("ts") - 1) % 30 >= 10 * k).where((F.dayofmonth("ts") - 1) % 30 < 10 * k + 10).coalesce(1).write.mode("append").parquet(str(src))
    return d, spark.readStream.schema(d.schema).option("maxFilesPerTrigger", 1).parquet(str(src)), tmp_path


def drain(df, name, mode="append"):
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    try:
        assert q.awaitTermination(90)
    finally:
        q.stop()
    return df.sparkSession.table(name)


def rows(df, *cols):
    return sorted(tuple(r[c] for c in cols) for r in df.collect())


def test_windows_equal_their_batch_twins(stream):
    batch, live, _ = stream
    cols = ("start", "user_id", "vmin", "vmax", "n")
    for name, args in (("tumble", ("1 day", None)), ("slide", ("1 day", "6 hours"))):
        want = rows(S.window_intervals(batch, *args), *cols)
        got = rows(drain(S.window_intervals(live, *args, delay="2 hours"), name, "update"), *cols)
        last = {}
        for r in got:  # update mode gives every version; the one with most rows is the last
            last[r[:2]] = max(last.get(r[:2], r), r, key=lambda x: x[4])
        # files are in the order of days, so nothing is late
        assert sorted(last.values()) == want


def test_closed_windows_come_once(stream):
    batch, live, _ = stream
    got = rows(drain(S.window_intervals(live, delay="1 hour"), "closed"), "start", "user_id", "vmin", "vmax")
    want = set(rows(S.window_intervals(batch), "start", "user_id", "vmin", "vmax"))
    assert len(got) == len(set(got)) and set(got) <= want and len(got) > 0.6 * len(want)


def test_late_rows(spark, tmp_path):
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    parts = [[(1, "2024-01-01 10:00:00", 7, "a", 1.0, "")], [(2, "2024-01-02 01:00:00", 7, "a", 9.0, "")], [(3, "2024-01-01 11:00:00", 7, "a", 5.0, "")], [(4, "2024-01-05 00:00:00", 7, "a", 2.0, "")], [(5, "2024-01-01 12:00:00", 7, "a", 100.0, "")], [(6, "2024-01-09 00:00:00", 7, "a", 2.0, "")]]
    src = tmp_path / "late"
    src.mkdir()
    live = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(src))
    q = S.window_intervals(live, delay="6 hours").writeStream.outputMode("append").format("memory").queryName("late").start()
    for rs in parts:
        d = spark.createDataFrame(rs, schema.replace("ts timestamp", "ts string")).withColumn("ts", F.to_timestamp("ts"))
        d.coalesce(1).write.mode("append").parquet(str(src))
        q.processAllAvailable()
    q.stop()
    first = [r for r in spark.table("late").collect() if str(r.start).startswith("2024-01-01")]
    assert [(r.vmin, r.vmax, r.n) for r in first] == [(100, 500, 2)]  # row 3 was in time, row 5 too late


def test_sessions_dedup_extent_watch(stream):
    batch, live, _ = stream
    want = rows(S.session_intervals(batch), "start", "user_id", "vmin", "vmax", "n")
    got = rows(drain(S.session_intervals(live, delay="1 hour"), "sessions"), "start", "user_id", "vmin", "vmax", "n")
    assert set(got) <= set(want) and len(got) > 0.5 * len(want)
    twice = live.unionByName(live)
    assert drain(S.distinct_events(twice), "once").count() == batch.select("event_id").distinct().count()
    ext = drain(S.running_extent(live), "extent").groupBy("user_id").agg(F.min("vmin").alias("vmin"), F.max("vmax").alias("vmax"))
    whole = batch.groupBy("user_id").agg(F.min(F.round(F.col("value") * 100).cast("long")).alias("vmin"), F.max(F.round(F.col("value") * 100).cast("long")).alias("vmax"))
    assert rows(ext, "user_id", "vmin", "vmax") == rows(whole, "user_id", "vmin", "vmax")
    lams = batch.sparkSession.createDataFrame([(3481,)], "lam long")
    hit = drain(S.watch(S.window_intervals(live, delay="1 hour"), lams), "watch")
    assert hit.where("vmin > lam or vmax < lam").isEmpty() and hit.count() > 0


def test_stream_index(stream):
    batch, live, tmp = stream
    q = S.stream_index(S.window_intervals(live, delay="1 hour"), str(tmp / "ix"), str(tmp / "cp"))
    assert q.awaitTermination(90)
    ix = batch.sparkSession.read.parquet(str(tmp / "ix"))
    assert ix.where("n_mc < 1").isEmpty() and ix.select("step").distinct().count() >= 20
