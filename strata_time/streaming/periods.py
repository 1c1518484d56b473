"""Instants that arrive as a stream become periods; late ones repair what was emitted.

``events.ts`` has no zone, and watermarks need one that has: streams cast it on entry (the session
zone is UTC) and back on exit.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from strata_time.functions.periods import B, E

CLOSED = "user_id long, event_type string, vt_begin timestamp, vt_end timestamp"


def stream_events(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """A file stream of events with a time stamp that watermarks accept."""
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def stream_open_close(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each event closes its user's period before it. Events wait until the watermark passes them,
    so that order within the delay does not matter; older ones are dropped."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        waiting: list[Any] = list(state.get[0]) if state.exists else []
        items = [(pd.Timestamp(t), k) for t, k in (x.split("|", 1) for x in waiting)]
        if not state.hasTimedOut:
            for b in batches:
                items += list(zip(b["ts"], b["event_type"]))
        items.sort()
        mark = pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
        done = [i for i in range(len(items) - 1) if items[i + 1][0] <= mark]
        out = [(key[0], items[i][1], items[i][0], items[i + 1][0]) for i in done]
        rest = items[len(done) :]
        state.update(([f"{t.isoformat()}|{k}" for t, k in rest],))
        if len(rest) > 1:
            state.setTimeoutTimestamp(int(rest[1][0].value // 1_000_000) + 1)
        yield pd.DataFrame(out, columns=["user_id", "event_type", B, E])

    grouped = events.withWatermark("ts", delay).groupBy("user_id")
    return grouped.applyInPandasWithState(step, CLOSED, "waiting array<string>", "append", GroupStateTimeout.EventTimeTimeout)


def stream_delta_counts(events: DataFrame, width: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    """Events a window of time and type."""
    counted = events.withWatermark("ts", delay).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"))
    return counted.select(F.col("window.start").cast("timestamp_ntz").alias(B), F.col("window.end").cast("timestamp_ntz").alias(E), "event_type", "n")


def stream_sessions(events: DataFrame, gap: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    """Sessions as periods."""
    s = events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias(B), F.col("session_window.end").cast("timestamp_ntz").alias(E), "n")


def batch_open_close(events: DataFrame) -> DataFrame:
    """The same answer on a complete table: closed periods alone."""
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("ts")
    return events.select("user_id", "event_type", F.col("ts").alias(B), F.lead("ts").over(w).alias(E)).where(F.col(E).isNotNull())


def repaired(emitted: DataFrame, late: DataFrame) -> DataFrame:
    """Changes that late instants (user_id, event_type, ts) make to emitted periods: a retraction of
    each split period (sign -1) and its parts (sign +1)."""
    hit = emitted.join(late.select("user_id", F.col("event_type").alias("late_type"), "ts"), "user_id").where((F.col(B) < F.col("ts")) & (F.col(E) > F.col("ts")))
    parts = hit.groupBy("user_id", "event_type", B, E).agg(F.array_sort(F.collect_list(F.struct("ts", "late_type"))).alias("cuts"))
    retract = parts.select("user_id", "event_type", B, E, F.lit(-1).alias("sign"))
    starts = F.concat(F.array(F.struct(F.col(B).alias("ts"), F.col("event_type").alias("late_type"))), F.col("cuts"))
    ends = F.concat(F.transform("cuts", lambda x: x["ts"]), F.array(F.col(E)))
    pieces = parts.select("user_id", F.explode(F.arrays_zip(starts.alias("s"), ends.alias("e"))).alias("x"))
    return retract.unionByName(pieces.select("user_id", F.col("x.s.late_type").alias("event_type"), F.col("x.s.ts").alias(B), F.col("x.e").alias(E), F.lit(1).alias("sign")))
