"""Structured Streaming forms of dynamic associations and running entity scores, with batch twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, files_at_once: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_at_once).parquet(folder)


def scored_events(events: DataFrame) -> DataFrame:
    return events.select("event_id", "ts", "user_id", "event_type", F.round(F.col("value") * 100).cast("long").alias("impact"), F.get_json_object("props", "$.k").cast("long").alias("key"))


def window_scores(events: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Exact score of each user for each event type in tumbling or sliding windows. Rows behind the watermark are dropped; the same code runs on a batch."""
    e = scored_events(events)
    if events.isStreaming:
        e = e.withWatermark("ts", late)
    w = F.window("ts", length, slide or length)
    return e.groupBy(w.alias("w"), "user_id", "event_type").agg(F.sum("impact").alias("score"), F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "event_type", "score", "n")


def session_scores(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    e = scored_events(events)
    if events.isStreaming:
        e = e.withWatermark("ts", late)
    return e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.sum("impact").alias("score"), F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "score", "n")


def distinct_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def bought_after_click(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """(user, key) pairs of a click followed by a purchase of the user in time: an interval join, which on streams forgets state behind the watermark."""
    e = scored_events(events)
    if events.isStreaming:
        e = e.withWatermark("ts", "1 hour")
    c = e.where("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("ts").alias("ct"))
    p = e.where("event_type = 'purchase'").select("user_id", "key", "ts")
    return p.join(c, F.expr(f"user_id = cu AND ts >= ct AND ts <= ct + INTERVAL {within}")).select(F.col("user_id").alias("e_1"), F.col("key").alias("e_2"), "ts")


def association_windows(events: DataFrame, length: str = "7 days", late: str = "1 hour") -> DataFrame:
    """(start, e_1, e_2) of purchases by window: the newest closed window is the snapshot that a query sees."""
    e = scored_events(events).where("event_type = 'purchase'")
    if events.isStreaming:
        e = e.withWatermark("ts", late)
    return e.groupBy(F.window("ts", length).alias("w"), F.col("user_id").alias("e_1"), F.col("key").alias("e_2")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "e_1", "e_2", "n")


def with_mentions(events: DataFrame, mentions: DataFrame) -> DataFrame:
    """Stream-static join."""
    return scored_events(events).join(mentions, F.col("event_id") == F.col("doc_id"))


def late_rows(run) -> int:
    """Rows that a running or ended query has dropped behind its watermark, as far as its recent progress tells."""
    return sum(op.numRowsDroppedByWatermark for p in run.recentProgress for op in p.stateOperators)


def append_stream(postings: DataFrame, store: Callable[[DataFrame, int], None], checkpoint: str):
    """New postings go to a stored index batch by batch. ``store`` must write a batch under its number, so one that comes again after a failure replaces itself."""
    return postings.writeStream.foreachBatch(store).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def each_snapshot(stream: DataFrame, checkpoint: str, answer: Callable[[DataFrame, int], None]):
    """Runs ``answer`` on every micro-batch until the input is used up."""
    return stream.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
