"""Streaming discovery: connections from ordered events as they come, evidence by window, and edges gone stale.

Keyed state holds one row a key (the last event of a user, the last sighting of an edge); rows behind the watermark are dropped by the
engine; sinks are written by batch id, so a restart from the checkpoint repeats none.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowtrace.plans.scratch import Scratch

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events_stream(spark: SparkSession, sf_dir: str, watermark: str = "1 hour") -> DataFrame:
    """`events` as a stream with event time and a watermark; the table may be a file or a folder."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/events.parquet")
    folder = path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()
    reader = spark.readStream.schema(EVENTS)
    raw = reader.parquet(f"{sf_dir}/events.parquet") if folder else reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def pairs(events: DataFrame, ttl_ms: int = 7 * 86_400_000) -> DataFrame:
    """(src, dst, ts): type of a user's event and of the next one, if that comes within ``ttl_ms``; of equal times the smaller event_id is first.

    Events wait in the user's state until the watermark has passed them, so that one that comes late, but before the watermark, still
    takes its place in the order. State: the last event passed and those that wait; a user's state goes ``ttl_ms`` after the last event.
    """

    def run(key: Any, batches: Iterator[pd.DataFrame], state: Any) -> Iterator[pd.DataFrame]:
        last, at, waiting = None, None, []
        if state.exists:
            last, at, *columns = state.get
            waiting = list(zip(*columns, strict=True))
        for b in batches:  # none at a timeout
            waiting += zip(b["us"].tolist(), b["event_id"].tolist(), b["event_type"].tolist(), strict=True)
        waiting.sort(key=lambda e: e[:2])
        passed, out = state.getCurrentWatermarkMs() * 1000, []
        while waiting and waiting[0][0] <= passed:
            ts, _, kind = waiting.pop(0)
            if at is not None and ts - at <= ttl_ms * 1000:
                out.append((last, kind, ts))
            last, at = kind, ts
        if waiting or (at is not None and at // 1000 + ttl_ms >= passed // 1000):
            state.update((last, at, [e[0] for e in waiting], [e[1] for e in waiting], [e[2] for e in waiting]))
            state.setTimeoutTimestamp(max(waiting[0][0] // 1000 if waiting else at // 1000 + ttl_ms, passed // 1000) + 1)
        elif state.exists:
            state.remove()
        yield pd.DataFrame(out, columns=["src", "dst", "us"])

    keep = "last string, at long, waiting_ts array<long>, waiting_id array<long>, waiting_type array<string>"
    placed = events.where("ts is not null and user_id is not null").withColumn("us", F.unix_micros("ts"))
    return placed.groupBy("user_id").applyInPandasWithState(run, "src string, dst string, us long", keep, "append", "EventTimeTimeout").select("src", "dst", F.timestamp_micros("us").alias("ts"))


def windowed(found: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """(day, src, dst, n): evidence by tumbling or sliding windows."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return found.groupBy(w.alias("w"), "src", "dst").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "src", "dst", "n")


def sessions(events: DataFrame, gap: str = "2 hours") -> DataFrame:
    """(user_id, start, n_events, path): sessions that are over, with the types in order."""
    by = events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n_events"), F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("e"))
    return by.select("user_id", F.col("w.start").alias("start"), "n_events", F.array_join(F.transform("e", lambda x: x["event_type"]), ">").alias("path"))


def stale(found: DataFrame, ttl_ms: int = 3 * 86_400_000) -> DataFrame:
    """(src, dst, status, last_seen): an edge unseen for ``ttl_ms`` of event time, told once by its timer."""

    def run(key: Any, batches: Iterator[pd.DataFrame], state: Any) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            seen = state.get[0]
            state.remove()
            yield pd.DataFrame({"src": [key[0]], "dst": [key[1]], "status": ["stale"], "ms": [seen]})
            return
        newest = max(int(b["ms"].max()) for b in batches)
        newest = max(newest, state.get[0]) if state.exists else newest
        state.update((newest,))
        state.setTimeoutTimestamp(max(newest + ttl_ms, state.getCurrentWatermarkMs() + 1))

    timed = found.where("ts is not null").withColumn("ms", F.unix_millis("ts"))
    told = timed.groupBy("src", "dst").applyInPandasWithState(run, "src string, dst string, status string, ms long", "seen long", "append", "EventTimeTimeout")
    return told.select("src", "dst", "status", F.timestamp_millis("ms").alias("last_seen"))


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Everything there is now, written to the shared folder by batch and read back."""
    spark = stream.sparkSession
    scratch = Scratch(spark)
    path = f"{scratch.root}/{name}"

    def put(batch: DataFrame, k: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={k}")  # again after a restart: the same rows

    query = stream.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(path)


def stream_discover(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst, n): hand-offs between event types."""
    found = drained(pairs(events_stream(spark, sf_dir)), "pairs")
    return found.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n"))


def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drained(sessions(events_stream(spark, sf_dir)), "sessions").groupBy("n_events").agg(F.count(F.lit(1)).alias("n_sessions"))


def stream_stale(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst, status) of user-type edges unseen for three days before the last event."""
    events = events_stream(spark, sf_dir).select(F.col("user_id").cast("string").alias("src"), F.col("event_type").alias("dst"), "ts")
    return drained(stale(events), "stale").select("src", "dst", "status")
