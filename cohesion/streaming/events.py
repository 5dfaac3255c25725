"""Streams of edges: sources, windowed degrees, joins, state."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import StructType

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Events of a folder of parquet files, some files a batch, with their event time."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def event_edges(events: DataFrame) -> DataFrame:
    """(u, v, ts) edges between users and properties."""
    return events.select(F.col("user_id").alias("u"), F.get_json_object("props", "$.k").cast("long").alias("v"), "ts").where("v IS NOT NULL")


def tumbling_degree(edges: DataFrame, watermark: str = "1 hour", width: str = "1 day") -> DataFrame:
    """(u, start, n) edges of each user by window; rows later than the watermark are dropped."""
    return edges.withWatermark("ts", watermark).groupBy("u", F.window("ts", width).alias("w")).agg(F.count("*").alias("n")).select("u", F.col("w.start").alias("start"), "n")


def sliding_degree(edges: DataFrame, watermark: str = "1 hour", width: str = "1 day", step: str = "12 hours") -> DataFrame:
    return edges.withWatermark("ts", watermark).groupBy("u", F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n")).select("u", F.col("w.start").alias("start"), "n")


def sessions(edges: DataFrame, watermark: str = "1 hour", gap: str = "6 hours") -> DataFrame:
    """(u, start, n) sessions of each user."""
    return edges.withWatermark("ts", watermark).groupBy("u", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("u", F.col("w.start").alias("start"), "n")


def first_arrivals(edges: DataFrame, watermark: str = "1 day") -> DataFrame:
    """Each edge once within the watermark: state is bounded by it."""
    return edges.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["u", "v"])


def with_locator(edges: DataFrame, members: DataFrame) -> DataFrame:
    """Stream-static join: edges of users that an index knows, with their number of entries."""
    known = members.where(F.col("vid").bitwiseAND(1) == 0).groupBy(F.shiftright("vid", 1).alias("u")).agg(F.count("*").alias("entries"))
    return edges.join(known, "u")


def followed(clicks: DataFrame, purchases: DataFrame, within: str = "2 hours", watermark: str = "1 hour") -> DataFrame:
    """Stream-stream join: purchases of a user at most ``within`` after one of their clicks; both sides' state is bounded."""
    c = clicks.select(F.col("user_id").alias("u"), F.col("ts").alias("click_ts")).withWatermark("click_ts", watermark)
    p = purchases.select(F.col("user_id").alias("pu"), F.col("ts").alias("buy_ts")).withWatermark("buy_ts", watermark)
    return c.join(p, F.expr(f"u = pu AND buy_ts >= click_ts AND buy_ts <= click_ts + INTERVAL {within}")).select("u", "click_ts", "buy_ts")


def running_degree(edges: DataFrame, timeout: str = "1 day") -> DataFrame:
    """(u, n) distinct-edge count so far of each user with news; state goes after ``timeout`` of event time without any."""
    milliseconds = int(pd.Timedelta(timeout).total_seconds() * 1000)

    def update(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        seen = set(state.get[0]) if state.exists else set()
        for part in parts:
            seen |= set(part["v"].tolist())
        state.update((sorted(seen),))
        state.setTimeoutTimestamp(state.getCurrentWatermarkMs() + milliseconds)
        yield pd.DataFrame({"u": [key[0]], "n": [len(seen)]})

    out, kept = StructType.fromDDL("u long, n long"), StructType.fromDDL("vs array<long>")
    return edges.withWatermark("ts", "1 hour").groupBy("u").applyInPandasWithState(update, out, kept, "update", GroupStateTimeout.EventTimeTimeout)
