"""Capture of lineage from a token stream, and upkeep of a transitive store.

Actors that remember nothing need no state. Actors that remember a bounded
number of inputs keep these for each key; a key that stays silent past the
watermark is forgotten, so memory is bounded, and its next firing starts afresh.
Unbounded memory grows without end by definition and is left to batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import local_id
from ..sources.io import cut
from ..stores import incremental

EDGES = "trace_id string, src string, inv_id string, dst string"


def token_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet", per_trigger: int = 1) -> DataFrame:
    """The event table as a stream of files."""
    schema = spark.read.parquet(f"{folder}/{pattern}").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", pattern).option("maxFilesPerTrigger", per_trigger).parquet(folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))  # watermarks need a time zone


def stateless(events: DataFrame) -> DataFrame:
    """Each event is a firing that read its own token; repeated tokens are dropped by the caller's watermark."""
    return events.select(
        F.col("user_id").cast("string").alias("trace_id"), local_id("in", "event_id").alias("src"), F.concat_ws(":", "event_type", "event_id").alias("inv_id"), local_id("out", "event_id").alias("dst")
    )


def stateful(events: DataFrame, memory: int, lateness: str = "10 minutes", idle_minutes: int = 60) -> DataFrame:
    """Firings that also read the ``memory`` tokens before theirs of the same user and type."""

    def fire(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        ordinal, seen = state.get if state.exists else (0, [])
        seen, out = list(seen), []
        for token in sorted(int(t) for pdf in parts for t in pdf["event_id"]):
            ordinal += 1
            seen = [*seen, token][-(memory + 1) :]
            out += [(str(key[0]), f"in:{s}", f"{key[1]}:{ordinal}", f"out:{token}") for s in seen]
        state.update((ordinal, seen))
        state.setTimeoutTimestamp(max(state.getCurrentWatermarkMs(), 0) + idle_minutes * 60_000)
        yield pd.DataFrame(out, columns=["trace_id", "src", "inv_id", "dst"])

    keyed = events.withWatermark("ts", lateness).groupBy("user_id", "event_type")
    return keyed.applyInPandasWithState(fire, EDGES, "ordinal int, seen array<long>", "append", GroupStateTimeout.EventTimeTimeout)


def activity(events: DataFrame, width: str = "1 hour", lateness: str = "10 minutes") -> DataFrame:
    """Firings by actor in tumbling windows."""
    windows = events.withWatermark("ts", lateness).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n_firings"))
    return windows.select(F.col("w.start").alias("start"), "event_type", "n_firings")


def sessions(events: DataFrame, gap: str = "30 minutes", lateness: str = "10 minutes") -> DataFrame:
    """Runs of a user's events with no gap as long as ``gap``."""
    return events.withWatermark("ts", lateness).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n_events")).select("user_id", F.col("w.start").alias("start"), "n_events")


class ClosureSink:
    """``foreachBatch`` target that keeps the closure of all pairs seen; the order of their arrival doesn't matter."""

    def __init__(self, spark: SparkSession):
        self.closed = spark.createDataFrame([], "trace_id string, src string, dst string")

    def __call__(self, batch: DataFrame, epoch: int) -> None:
        new = cut(batch.select("trace_id", "src", "dst").distinct(), "batch")
        if not new.isEmpty():
            self.closed = incremental.append(self.closed, new)
