"""Profiles of event streams: windows, session paths, joins, and incremental roll-ups.

Event times must be TIMESTAMP; tables with timestamps without zone are cast in UTC by ``event_stream``."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from calltrees.functions.frames import node_id


def event_stream(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """The events of a directory of Parquet files as a stream."""
    schema = spark.read.parquet(path).schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("cents", F.round(F.col("value") * 100).cast("long"))


def windowed(events: DataFrame, size: str, slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Sums by event type and tumbling or sliding window; rows later than the delay are dropped."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    sums = events.withWatermark("ts", delay).groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("samples"), F.sum("cents").alias("cents"))
    return sums.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "samples", "cents")


def session_windows(events: DataFrame, gap: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    sums = events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("samples"), F.sum("cents").alias("cents"))
    return sums.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "samples", "cents")


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def with_attributes(events: DataFrame, attributes: DataFrame, key: str) -> DataFrame:
    """A stream joined to a static table."""
    return events.join(attributes, key, "left")


def click_to_purchase(events: DataFrame, within: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    """Two streams joined on user and an interval of time; both watermarks bound the state."""
    e = events.withWatermark("ts", delay)
    c = e.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("click"), F.col("ts").alias("t0"))
    p = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("t1"))
    return c.join(p, F.expr(f"u = user_id AND t1 >= t0 AND t1 <= t0 + interval {within}")).select("click", "purchase")


_STATE = "path array<string>, last timestamp"
_OUT = "trail array<string>, samples long, cents long"


def session_paths(events: DataFrame, root: str = "session", gap_hours: int = 6, delay: str = "1 hour") -> DataFrame:
    """(trail, samples, cents) for each event: the path of its user's session so far.  A user's state is the open path; it goes when event time
    passes the gap.  Events of a batch are taken in order of time; one before the last seen of its user joins the open path."""
    gap = pd.Timedelta(hours=gap_hours)

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        path, last = ([], None)
        if state.exists:
            held = state.get
            path, last = list(held[0]), pd.Timestamp(held[1])
        rows = pd.concat(list(parts)).sort_values(["ts", "event_id"])
        trails = []
        for ts, kind in zip(rows["ts"], rows["event_type"], strict=True):
            if last is None or ts - last > gap:
                path = []
            path = [*path, kind]
            last = ts if last is None else max(last, ts)
            trails.append([root, *path])
        state.update((path, last.to_pydatetime()))
        expires = int((last + gap).value // 10**6)
        if expires > state.getCurrentWatermarkMs():
            state.setTimeoutTimestamp(expires)
        yield pd.DataFrame({"trail": trails, "samples": 1, "cents": rows["cents"].to_numpy()})

    keyed = events.withWatermark("ts", delay).select("user_id", "ts", "event_id", "event_type", "cents").groupBy("user_id")
    return keyed.applyInPandasWithState(step, _OUT, _STATE, "append", "EventTimeTimeout")


def roll_up(paths: DataFrame, folder: str, checkpoint: str):
    """Starts a query that keeps sums by node, a directory for each batch: a batch that runs again replaces its own directory, so
    sums count every event once.  ``rolled`` adds the directories up."""

    def merge(batch: DataFrame, number: int) -> None:
        sums = batch.groupBy("trail").agg(F.sum("samples").alias("samples"), F.sum("cents").alias("cents"))
        sums.withColumn("nid", node_id(F.col("trail"))).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    return paths.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def rolled(spark: SparkSession, folder: str) -> DataFrame:
    return spark.read.parquet(folder).groupBy("nid", "trail").agg(F.sum("samples").alias("samples"), F.sum("cents").alias("cents"))
