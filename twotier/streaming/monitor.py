"""Structured Streaming: load monitoring, sessions, sticky tags, ingestion and rebalancing."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twotier.sources.tables import publish

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def requests(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """Events as a stream of files; the time becomes one that watermarks accept."""
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def load_monitor(events: DataFrame, users: DataFrame, window: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Load of every component by window: events by user to ``users(user_id, component)``, a table joined anew in each batch."""
    placed = events.withWatermark("ts", late).join(users, "user_id")
    span = F.window("ts", window, slide) if slide else F.window("ts", window)
    return placed.groupBy(span.alias("w"), "component").agg(F.sum(F.col("value").cast("decimal(18,2)")).alias("load"), F.count(F.lit(1)).alias("requests")).select(F.col("w.start").alias("start"), "component", "load", "requests")


def user_sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    sessions = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count(F.lit(1)).alias("requests"))
    return sessions.select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "requests")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def sticky_tags(events: DataFrame, groups: DataFrame, ttl_seconds: int = 3600, idle: str = "30 days", late: str = "1 day") -> DataFrame:
    """``event_id, user_id, ts, tag, refresh``: each user's tag as state; it is fetched (from ``groups(user_id, group)``, joined in) when it is missing or has reached its lifetime.

    State goes when the watermark is ``idle`` past a user's last event, in event time, so a run over the files at hand
    ends with them. Events more than ``late`` behind the newest one are dropped, as by any watermark. A user without a
    group takes the one of the missing-key rule if ``groups`` says so; a null user has no state and no row here.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def follow(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        tag, at = state.get if state.exists else (None, None)
        last = 0
        for batch in batches:
            batch = batch.sort_values(["ts", "event_id"])
            tags, fresh = [], []
            for ts, group in zip(batch["ts"], batch["group"], strict=True):
                now = int(ts.timestamp())
                last = max(last, now)
                refresh = at is None or now - at >= ttl_seconds
                if refresh:
                    tag, at = int(group), now
                tags.append(tag)
                fresh.append(refresh)
            yield batch[["event_id", "user_id", "ts"]].assign(tag=tags, refresh=fresh)
        state.update((tag, at))
        state.setTimeoutTimestamp(max(last * 1000, state.getCurrentWatermarkMs()) + idle_ms)

    idle_ms = {"days": 86_400_000, "hours": 3_600_000}[idle.split()[1]] * int(idle.split()[0])
    rows = events.withWatermark("ts", late).join(groups, "user_id").select("event_id", "user_id", "ts", "group")
    return rows.groupBy("user_id").applyInPandasWithState(follow, "event_id long, user_id long, ts timestamp, tag int, refresh boolean", "tag int, at long", "update", GroupStateTimeout.EventTimeTimeout)


def rebalance_sink(path: str, step: Callable[[DataFrame], DataFrame]) -> Callable[[DataFrame, int], None]:
    """For ``foreachBatch``: publishes the placement that ``step`` makes of a batch of loads as the version of the batch, so a repeated batch changes nothing."""

    def write(batch: DataFrame, batch_id: int) -> None:
        publish(step(batch), path, batch_id)

    return write


def log_to_edges(events: DataFrame) -> DataFrame:
    """Query-record edges by day, for the next static run."""
    return events.select(F.to_date("ts").alias("day"), F.col("user_id").alias("query"), F.get_json_object("props", "$.k").cast("long").alias("record"))
