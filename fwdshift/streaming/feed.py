"""Change feeds as streams: churn by window, flaps, latest routes, joins, and updates of the engine."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    """The event table as a stream; timestamps get a zone, as watermarks need one."""
    r = spark.readStream.schema(EVENTS)
    if files_per_trigger:
        r = r.option("maxFilesPerTrigger", files_per_trigger)
    return r.parquet(path).withColumn("ts", F.col("ts").cast("timestamp")).withColumn("k", F.from_json("props", "k int").getField("k"))


def hourly_churn(feed: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes", limit: int = 2) -> DataFrame:
    """Effective route changes by tumbling (or sliding) window."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    hit = feed.where(F.col("event_type").isin("click", "error", "purchase") & (F.col("k") < limit))
    return (hit.withWatermark("ts", late) if hit.isStreaming else hit).groupBy(w.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def flaps(feed: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Episodes of errors of one entity with less than `gap` between them."""
    e = feed.where("event_type = 'error'")
    e = e.withWatermark("ts", late) if e.isStreaming else e
    return e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def deduplicated(feed: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Repeated announcements of one entity within the watermark, once."""
    return feed.withWatermark("ts", late).dropDuplicatesWithinWatermark(["user_id", "event_type"])


def enriched(feed: DataFrame, topology: DataFrame) -> DataFrame:
    """Stream with static topology by link id = entity mod 50."""
    return feed.withColumn("scenario", (F.col("user_id") % 50 + 1).cast("bigint")).join(topology, "scenario", "left")


def withdraw_then_announce(feed: DataFrame, other: DataFrame, within: str = "5 minutes", late: str = "10 minutes") -> DataFrame:
    """Pairs of a withdrawal and an announcement of one entity soon after: a join of two streams over an interval."""
    a = feed.where("event_type = 'error'").select("user_id", F.col("ts").alias("gone"))
    b = other.where("event_type = 'click'").select(F.col("user_id").alias("uid"), F.col("ts").alias("back"))
    if feed.isStreaming:
        a, b = a.withWatermark("gone", late), b.withWatermark("back", late)
    return a.join(b, F.expr(f"user_id = uid and back >= gone and back <= gone + interval {within}")).select("user_id", "gone", "back")


def latest_routes(feed: DataFrame) -> DataFrame:
    """Signed facts (entity, kind, diff) as the latest state of each entity changes; state is kept by key."""

    def step(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held = state.get[0] if state.exists else None
        rows = []
        for pdf in frames:
            for e in pdf.sort_values(["ts", "event_id"]).event_type:
                kind = {"click": "up", "purchase": "changed", "error": "down"}.get(e)
                if kind is None or kind == held:
                    continue
                if held is not None:
                    rows.append((int(key[0]), held, -1))
                rows.append((int(key[0]), kind, 1))
                held = kind
        if held is not None:
            state.update((held,))
        yield pd.DataFrame(rows, columns=["entity", "kind", "diff"])

    return feed.select("user_id", "event_id", "ts", "event_type").groupBy("user_id").applyInPandasWithState(step, "entity bigint, kind string, diff int", "kind string", "append", "NoTimeout")


def run(feed: DataFrame, handle: Callable[[DataFrame, int], None], checkpoint: str):
    """One micro-batch is one batched update; `handle` must be idempotent by batch id."""
    return feed.writeStream.foreachBatch(handle).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
