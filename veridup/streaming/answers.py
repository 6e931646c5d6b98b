"""Probabilities over a stream of events: rows of one user, kind and window are alternative versions of one happening."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.distances import category
from ..operators.probability import prob_by_info_loss

ID = ("user_id", "event_type")


def slot_answers(events: DataFrame, window: str = "1 day", slide: str | None = None, condition: str = "value > 50", watermark: str | None = "1 hour") -> DataFrame:
    """(window_start, user_id, event_type, size, probability) for each entity of a window: the chance that its true row
    meets the condition, all rows being equally likely. On a stream a window is emitted once, when the watermark has
    passed it; later rows are dropped. A bounded frame gives the same for all its windows."""
    events = _watermarked(events, watermark)
    frame = F.window("ts", window, slide) if slide else F.window("ts", window)
    return _shares(events.groupBy(frame.alias("w"), *ID), condition)


def session_answers(events: DataFrame, gap: str = "30 minutes", condition: str = "value > 50", watermark: str | None = "1 hour") -> DataFrame:
    """As slot_answers for windows that end after a gap without rows."""
    events = _watermarked(events, watermark)
    return _shares(events.groupBy(F.session_window("ts", gap).alias("w"), *ID), condition)


def _watermarked(events: DataFrame, watermark: str | None) -> DataFrame:
    """Streams need points in time, which time stamps without a zone become in the session's zone."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark) if events.isStreaming and watermark else events


def _shares(grouped, condition: str) -> DataFrame:
    out = grouped.agg(F.count("*").alias("size"), F.count_if(F.expr(condition)).alias("n"))
    return out.where("n > 0").select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), *ID, "size", (F.col("n") / F.col("size")).alias("probability"))


def without_repeats(events: DataFrame, key: str = "event_id", watermark: str = "1 hour") -> DataFrame:
    """Rows whose key was not seen within the watermark."""
    if not events.isStreaming:
        return events.dropDuplicates([key])
    return _watermarked(events, watermark).dropDuplicatesWithinWatermark([key])


def streamed_summaries(events: DataFrame, attrs: list[str], window: str = "1 day", watermark: str | None = "1 hour") -> DataFrame:
    """(window_start, user_id, event_type, attr, value, cnt): the counts that make up each entity's summary, kept in the
    stream's state and added to as rows arrive, since summaries of disjoint rows merge by adding counts. Write it in
    update or append mode; sizes are the counts of any one attribute."""
    events = _watermarked(events, watermark)
    cells = F.array(*[F.struct(F.lit(a).alias("attr"), category(a).alias("value")) for a in attrs])
    rows = events.select("ts", *ID, F.explode(cells).alias("c"))
    counts = rows.groupBy(F.window("ts", window).alias("w"), *ID, "c.attr", "c.value").agg(F.count("*").alias("cnt"))
    return counts.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), *ID, "attr", "value", "cnt")


def annotate_batches(events: DataFrame, attrs: list[str], sink: Callable[[DataFrame, int], None], checkpoint: str):
    """Starts a query that gives each micro-batch probabilities by information loss, per user, kind and day, and hands it on."""

    def each(batch: DataFrame, number: int) -> None:
        keyed = batch.withColumn("slot", F.date_trunc("day", "ts"))
        sink(prob_by_info_loss(keyed, [*ID, "slot"], attrs), number)

    return events.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
