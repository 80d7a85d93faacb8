"""Streaming over events: windowed counts, slice statistics, joins with a standing assignment, intervals, state, deduplication."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.align import MOST_BROADCAST


def read_stream(spark: SparkSession, path: str, like: DataFrame, files_per_trigger: int = 1) -> DataFrame:
    """A stream of Parquet files that appear in a folder, in the order of their times."""
    return spark.readStream.schema(like.schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def windowed_counts(events: DataFrame, size: str, slide: str | None = None, delay: str | None = None) -> DataFrame:
    """(event_type, start, n) by windows of time; batch or, with a delay for late rows, stream."""
    timed = events.withColumn("at", F.col("ts").cast("timestamp"))
    if delay:
        timed = timed.withWatermark("at", delay)
    window = F.window("at", size, slide) if slide else F.window("at", size)
    return timed.groupBy("event_type", window.alias("w")).agg(F.count("*").alias("n")).select("event_type", F.col("w.start").alias("start"), "n")


def session_counts(events: DataFrame, gap: str, delay: str | None = None) -> DataFrame:
    """(user_id, start, n) of sessions that end after a gap."""
    timed = events.withColumn("at", F.col("ts").cast("timestamp"))
    if delay:
        timed = timed.withWatermark("at", delay)
    return timed.groupBy("user_id", F.session_window("at", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def stream_counts(events: DataFrame, delay: str = "1 hour", size: str = "1 day") -> DataFrame:
    """Counts of closed windows; rows later than the watermark are dropped."""
    return windowed_counts(events, size, delay=delay)


def stream_slice_stats(events: DataFrame, units: int, sites: int) -> DataFrame:
    """(unit, site, n), kept up to date: what a planner needs to plan anew after each batch."""
    return events.groupBy(F.pmod("user_id", F.lit(units)).alias("unit"), F.pmod("event_id", F.lit(sites)).cast("int").alias("site")).agg(F.count("*").alias("n"))


def plan_each_batch(stats: DataFrame, plan: Callable[[DataFrame, int], None], checkpoint: str, trigger_once: bool = True):
    """Hands the changed slices of each batch to a planner."""
    writer = stats.writeStream.outputMode("update").option("checkpointLocation", checkpoint).foreachBatch(plan)
    return (writer.trigger(availableNow=True) if trigger_once else writer).start()


def stream_join_static(events: DataFrame, assignment: DataFrame, units: int) -> DataFrame:
    """Events with the home site of their unit, by a standing assignment (unit, home)."""
    small = F.broadcast(assignment) if units <= MOST_BROADCAST else assignment
    return events.withColumn("unit", F.pmod("user_id", F.lit(units))).join(small, "unit")


def stream_interval_join(left: DataFrame, right: DataFrame, minutes: int = 10, delay: str = "1 hour") -> DataFrame:
    """(buy, other): events of a user in the minutes before a purchase; both streams forget what can no longer match."""
    buys = left.where("event_type = 'purchase'").select(F.col("event_id").alias("buy"), F.col("user_id").alias("u"), F.col("ts").cast("timestamp").alias("at")).withWatermark("at", delay)
    near = right.select("event_id", "user_id", F.col("ts").cast("timestamp").alias("t")).withWatermark("t", delay)
    on = (F.col("u") == F.col("user_id")) & (F.col("t") > F.col("at") - F.expr(f"interval {minutes} minutes")) & (F.col("t") < F.col("at"))
    return buys.join(near, on).select("buy", F.col("event_id").alias("other"))


def unit_growth(events: DataFrame, units: int, limit: int, idle: str | None = None, delay: str = "1 hour") -> DataFrame:
    """(unit, n, heavy): the running size of each unit and whether it has passed the limit, from state kept by unit.

    With idle (an interval such as '2 days'), a unit that gets no row for so long in event time is forgotten: it starts again from nothing.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    rest = int(pd.Timedelta(idle).total_seconds() * 1000) if idle else 0

    def grow(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        n, last = state.get if state.exists else (0, 0)
        for f in frames:
            n, last = n + len(f), max(last, int(f["ms"].max()))
        state.update((n, last))
        if rest:
            state.setTimeoutTimestamp(max(last + rest, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"unit": [key[0]], "n": [n], "heavy": [n > limit]})

    timed = events.withColumn("at", F.col("ts").cast("timestamp"))
    if idle:
        timed = timed.withWatermark("at", delay)
    keyed = timed.select(F.pmod("user_id", F.lit(units)).alias("unit"), F.unix_millis("at").alias("ms"), "at").groupBy("unit")
    return keyed.applyInPandasWithState(grow, "unit long, n long, heavy boolean", "n long, last long", "update", GroupStateTimeout.EventTimeTimeout if idle else GroupStateTimeout.NoTimeout)


def stream_dedup_cells(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Events without later ones at the same coordinates (user, time), as long as the watermark remembers."""
    timed = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)
    return timed.dropDuplicatesWithinWatermark(["user_id", "at"])


def run_to_memory(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Everything there is now, to a table in memory."""
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.table(name)
