"""Action logs as streams: windows, deduplication, enrichment, per-user state."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lockstride.functions.scratch import remove, shared_dir

SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_actions(spark: SparkSession, path: str) -> DataFrame:
    """The log as a file stream; the time column becomes a TIMESTAMP, which watermarks need."""
    return spark.readStream.schema(SCHEMA).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def replay(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """All that is there now, through a memory sink; for results of report size."""
    name = f"s{uuid.uuid4().hex}"
    place = f"{shared_dir(stream.sparkSession).rstrip('/')}/{name}"
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", place).trigger(availableNow=True).start()
    q.awaitTermination()
    remove(stream.sparkSession, place)
    return stream.sparkSession.table(name)


def drained(stream: DataFrame) -> DataFrame:
    """All that is there now, through a file sink in the shared folder: rows of any number, each written once."""
    spark = stream.sparkSession
    place = f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    q = stream.writeStream.format("parquet").outputMode("append").option("path", f"{place}/rows").option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{place}/rows")


def windowed(stream: DataFrame, size: str = "1 day", slide: str | None = None, lateness: str = "1 day") -> DataFrame:
    """(start, event_type, n) per tumbling or sliding window."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.withWatermark("ts", lateness).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str = "6 hours", lateness: str = "1 day") -> DataFrame:
    """(user_id, start, n) per session of one user."""
    return (stream.withWatermark("ts", lateness).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
            .select("user_id", F.col("w.start").alias("start"), "n"))


def distinct_actors_stream(stream: DataFrame, size: str = "1 day", lateness: str = "1 day") -> DataFrame:
    """(start, event_type, actors): exact distinct counts need duplicates dropped before the count."""
    w = stream.withWatermark("ts", lateness).withColumn("w", F.window("ts", size)).dropDuplicates(["w", "event_type", "user_id"])
    return w.groupBy("w", "event_type").agg(F.count("*").alias("actors")).select(F.col("w.start").alias("start"), "event_type", "actors")


def deduplicated(stream: DataFrame, lateness: str = "1 day") -> DataFrame:
    """Each event once; an event's id is forgotten when the watermark has passed it, so the state keeps to the window of lateness."""
    return stream.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"])


def enriched(stream: DataFrame, users: DataFrame) -> DataFrame:
    """Actions joined to a static table of users."""
    return stream.join(users, stream["user_id"] == users["c_custkey"])


def running_counts(stream: DataFrame) -> DataFrame:
    """(user_id, n) updated by every batch, from state kept per user."""

    def step(key, batches, state):
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    return stream.groupBy("user_id").applyInPandasWithState(step, "user_id bigint, n bigint", "n bigint", "update", "NoTimeout")
