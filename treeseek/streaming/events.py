"""Streams over ``events``: posting counts, sessions, incremental index, standing queries."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.tables import SCHEMAS


def source(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """Events as they arrive as Parquet files in a folder."""
    return spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def tumbling(events: DataFrame, late: str = "1 hour", size: str = "1 day") -> DataFrame:
    """Posting counts of each event type in tumbling windows; batch and stream alike."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def trend(events: DataFrame, concepts: DataFrame, late: str = "1 hour") -> DataFrame:
    """Sliding counts of keywords: events join the static concept scores of their type (``event_type, keyword, cs``)."""
    joined = events.withWatermark("ts", late).join(F.broadcast(concepts), "event_type")
    return joined.groupBy(F.window("ts", "1 day", "6 hours").alias("w"), "keyword").agg(F.sum("cs").alias("weight")).select(F.col("w.start").alias("start"), "keyword", "weight")


def sessions(events: DataFrame, late: str = "1 hour", gap: str = "30 minutes") -> DataFrame:
    """One tree document for each user session: its bounds, events and value."""
    s = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("value"))
    return s.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n", "value")


def distinct_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Events without repeated ids inside the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def purchases_after_clicks(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: purchases at most an hour after a click of the same user."""
    side = lambda kind, name: events.where(F.col("event_type") == kind).select(F.col("user_id").alias(f"{name}_user"), F.col("ts").alias(f"{name}_ts"), F.col("event_id").alias(f"{name}_id")).withWatermark(f"{name}_ts", "2 hours")
    c, p = side("click", "click"), side("purchase", "purchase")
    return c.join(p, (F.col("click_user") == F.col("purchase_user")) & (F.col("purchase_ts") > F.col("click_ts")) & (F.col("purchase_ts") <= F.col("click_ts") + F.expr(f"interval {within}")))


def append_index(events: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Write posting deltas keyed by batch; a batch that is run again overwrites its own folder."""

    def put(batch: DataFrame, number: int) -> None:
        words = batch.select(F.col("user_id").alias("doc_id"), F.col("event_id").alias("node"), F.explode(F.array(F.lit("event"), F.col("event_type"))).alias("keyword"))
        words.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return events.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def alerts(events: DataFrame, wanted: list[str]) -> DataFrame:
    """Standing query: a row for each user once the user's events hold all wanted types. State: the types seen."""

    def watch(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen, told = state.get if state.exists else ([], False)
        seen = set(seen)
        for frame in frames:
            seen |= set(frame["event_type"]) & set(wanted)
        fire = not told and seen >= set(wanted)
        state.update((sorted(seen), told or fire))
        if fire:
            yield pd.DataFrame({"user_id": [key[0]]})

    return events.groupBy("user_id").applyInPandasWithState(watch, "user_id long", "seen array<string>, told boolean", "append", GroupStateTimeout.NoTimeout)
