"""Structured Streaming over the event table: logs become preferences as they arrive.

All functions take a streaming (or static) DataFrame of events and return one of the same kind, so
that batch and stream share their plans. State is bounded by watermarks; late rows are dropped.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet", per_trigger: int = 1) -> DataFrame:
    """Event files of a folder as a stream, with ts as a timestamp."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", pattern).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def daily_pairs(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """day, context, keyword, freq: per user and day the basket of event types, then how many
    baskets hold both words. Two chained windowed aggregations."""
    baskets = events.withWatermark("ts", late).groupBy(F.window("ts", "1 day"), "user_id").agg(F.collect_set("event_type").alias("kw"))
    pairs = baskets.select(F.window_time("window").alias("at"), F.explode("kw").alias("context"), "kw").select("at", "context", F.explode("kw").alias("keyword")).where("context <> keyword")
    return pairs.groupBy(F.window("at", "1 day").alias("w"), "context", "keyword").agg(F.count(F.lit(1)).alias("freq")).select(F.col("w.start").alias("day"), "context", "keyword", "freq")


def popularity(events: DataFrame, length: str = "7 days", slide: str = "1 day", late: str = "1 hour") -> DataFrame:
    """Sliding context-free popularity of event types."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", length, slide).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_baskets(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Sessions as log queries: (qid, keywords)."""
    s = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.collect_set("event_type").alias("keywords"), F.count(F.lit(1)).alias("n"))
    return s.select(F.concat_ws("/", "user_id", F.col("w.start")).alias("qid"), "keywords", "n")


def standing_query(events: DataFrame, customers: DataFrame, keyword: str) -> DataFrame:
    """New answers event - customer whose customer holds the keyword: a stream-static join."""
    holds = customers.where(F.array_contains(F.split(F.lower("c_mktsegment"), " "), keyword)).select("c_custkey", "c_name", "c_nationkey")
    joined = events.join(holds, events.user_id == holds.c_custkey)
    return joined.select("event_id", "ts", F.concat(F.lit("customer:"), F.col("c_custkey").cast("string"), F.lit("|events:"), F.col("event_id").cast("string")).alias("answer_id"))


def feedback(events: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Clicks followed by a purchase of the same user: a stream-stream interval join."""
    e = events.withWatermark("ts", late)
    clicks = e.where("event_type = 'click'").select(F.col("user_id").alias("u1"), F.col("ts").alias("clicked_at"), F.col("event_id").alias("click_id"))
    buys = e.where("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("ts").alias("bought_at"), F.col("event_id").alias("purchase_id"))
    on = F.expr(f"u1 = u2 AND bought_at > clicked_at AND bought_at <= clicked_at + INTERVAL {within}")
    return clicks.join(buys, on).select(F.col("u1").alias("user_id"), "click_id", "purchase_id")


def once(answers: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each answer id once within the watermark."""
    return answers.withWatermark("ts", late).dropDuplicatesWithinWatermark(["answer_id"])


def running_top(events: DataFrame, k: int = 3) -> DataFrame:
    """Per user the k largest values so far, re-emitted on change; state: k numbers a user."""

    def update(key, batches: Iterator[pd.DataFrame], state):
        best = list(state.get[0]) if state.exists else []
        for b in batches:
            best = sorted([*best, *b["value"].dropna().tolist()], reverse=True)[:k]
        state.update((best,))
        yield pd.DataFrame({"user_id": [key[0]], "best": [best]})

    grouped = events.select("user_id", "value").groupBy("user_id")
    return grouped.applyInPandasWithState(update, "user_id long, best array<double>", "best array<double>", "update", "NoTimeout")


def run_to_memory(stream: DataFrame, name: str, mode: str = "complete", checkpoint: str | None = None) -> DataFrame:
    """Run over what is there, then stop; the result as a table in the driver's memory (tests and
    small reports)."""
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    writer.start().awaitTermination()
    return stream.sparkSession.table(name)
