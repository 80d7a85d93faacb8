from pyspark.sql import functions as F

from tests.conftest import SF
from tilejoin.sources import tables as T
from tilejoin.streaming import streams


def folder(spark, tmp_path, events):
    """Events as files in order of time."""
    path = str(tmp_path / "in")
    ordered = events.orderBy("ts").coalesce(1)
    ordered.limit(500).write.mode("append").parquet(path)
    events.join(ordered.limit(500).select("event_id"), "event_id", "left_anti").coalesce(1).write.mode("append").parquet(path)
    return path


def test_windows_and_state(spark, tmp_path):
    events = T.table(spark, SF, "events")
    path = folder(spark, tmp_path, events)
    counts = streams.run_to_memory(streams.stream_counts(streams.read_stream(spark, path, events), "40 days"), "counts", str(tmp_path / "c1"))
    assert counts.count() == 0  # no window is closed within the delay
    stats = streams.run_to_memory(streams.stream_slice_stats(streams.read_stream(spark, path, events), 8, 3), "slices", str(tmp_path / "c2"), "complete")
    want = streams.stream_slice_stats(events, 8, 3)
    assert sorted(map(tuple, stats.collect())) == sorted(map(tuple, want.collect()))
    grown = streams.run_to_memory(streams.unit_growth(streams.read_stream(spark, path, events), 4, 100), "grown", str(tmp_path / "c3"), "update")
    last = {r.unit: r.n for r in grown.groupBy("unit").agg(F.max("n").alias("n")).collect()}
    assert sum(last.values()) == events.count()


def test_late_rows_are_dropped(spark, tmp_path):
    rows = [[(1, "2024-01-01 00:00:00", "a"), (2, "2024-01-05 00:00:00", "a")], [(4, "2024-01-09 00:00:00", "a")], [(3, "2024-01-01 01:00:00", "a"), (5, "2024-01-20 00:00:00", "a")]]
    path = str(tmp_path / "late")
    for i, part in enumerate(rows):
        spark.createDataFrame(part, "event_id long, ts string, event_type string").withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(path)
    like = spark.read.parquet(path)
    made = streams.run_to_memory(streams.stream_counts(streams.read_stream(spark, path, like), "1 hour"), "late_counts", str(tmp_path / "c"))
    first = {str(r.start)[:10]: r.n for r in made.collect()}
    assert first["2024-01-01"] == 1  # row 3 comes when its window is closed
    assert "2024-01-20" not in first


def test_idle_units_are_forgotten(spark, tmp_path):
    rows = [[(1, "2024-01-01 00:00:00", 0), (2, "2024-01-01 01:00:00", 1)], [(3, "2024-01-10 00:00:00", 1)], [(4, "2024-01-11 00:00:00", 1)], [(5, "2024-01-12 00:00:00", 0)]]
    path = str(tmp_path / "idle")
    for i, part in enumerate(rows):
        spark.createDataFrame(part, "event_id long, ts string, user_id long").withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(path)
    like = spark.read.parquet(path)
    for name, idle, want in (("kept", None, 2), ("idle", "2 days", 1)):
        made = streams.run_to_memory(streams.unit_growth(streams.read_stream(spark, path, like), 2, 2, idle), name, str(tmp_path / f"c-{name}"), "update")
        assert [r.n for r in made.where("unit = 0").collect()][-1] == want


def test_joins(spark, tmp_path):
    events = T.table(spark, SF, "events")
    path = folder(spark, tmp_path, events)
    homes = spark.createDataFrame([(u, u % 3) for u in range(8)], "unit long, home int")
    joined = streams.run_to_memory(streams.stream_join_static(streams.read_stream(spark, path, events), homes, 8).select("event_id", "home"), "homes", str(tmp_path / "c1"))
    assert joined.count() == events.count()
    near = streams.run_to_memory(streams.stream_interval_join(streams.read_stream(spark, path, events), streams.read_stream(spark, path, events), 600, "60 days"), "near", str(tmp_path / "c2"))
    want = streams.stream_interval_join(events, events, 600)
    assert near.count() == want.count()
    once = streams.run_to_memory(streams.stream_dedup_cells(streams.read_stream(spark, path, events), "60 days"), "once", str(tmp_path / "c3"))
    assert once.count() == events.select("user_id", "ts").distinct().count()


def test_plans_by_batch(spark, tmp_path):
    events, seen = T.table(spark, SF, "events"), []
    path = folder(spark, tmp_path, events)
    query = streams.plan_each_batch(streams.stream_slice_stats(streams.read_stream(spark, path, events), 4, 2), lambda df, i: seen.append((i, df.count())), str(tmp_path / "c"))
    query.awaitTermination()
    assert len(seen) >= 2 and all(n <= 8 for _, n in seen)
