"""Nearest neighbours over windows of an event stream: an object's instances in a window are its events in it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from urank.operators import exact, ranks


def windowed_objects(events: DataFrame, object_column: str, coords: list[Column], ts: str, window: str, slide: str | None = None, watermark: str | None = None, session_gap: str | None = None, event_id: str | None = None) -> DataFrame:
    """Instances by window: window_start, object_id, instance key, coords.

    Works on batch and streaming tables.  With a watermark, events later than that are dropped, and with ``event_id``
    repeats inside the watermark are too.  Session windows (``session_gap``) close after a pause of an object.
    """
    rows = events
    if watermark is not None:
        rows = rows.withWatermark(ts, watermark)
        if event_id is not None:
            rows = rows.dropDuplicatesWithinWatermark([event_id]) if rows.isStreaming else rows.dropDuplicates([event_id])
    elif event_id is not None:
        rows = rows.dropDuplicates([event_id])
    at = F.session_window(ts, session_gap) if session_gap else (F.window(ts, window, slide) if slide else F.window(ts, window))
    shaped = rows.select(F.col(object_column).cast("long").alias("object_id"), F.array(*coords).alias("coords"), ts)
    if session_gap:
        per = shaped.groupBy(at.alias("win_"), "object_id").agg(F.collect_list("coords").alias("all_"))  # a session of one object
        return per.select(F.col("win_.start").alias("window_start"), "object_id", F.posexplode("all_").alias("n_", "coords"))
    return shaped.withColumn("win_", at).select(F.col("win_.start").alias("window_start"), F.col("win_.end").alias("window_end"), "object_id", "coords")


def window_knn(rows: DataFrame, query: list[float], k: int, score: str = "expected") -> DataFrame:
    """The k nearest of every window: window_start, rank_no, object_id, score.  The window takes the place of a query."""
    numbered = rows.withColumn("instance_id", F.row_number().over(W.partitionBy("window_start", "object_id").orderBy("coords")).cast("long"))
    numbered = numbered.withColumn("w", F.lit(1).cast("long")).withColumn("w_total", F.count("*").over(W.partitionBy("window_start", "object_id")))
    from urank.functions.geometry import distance
    from urank.model import dimension

    d = distance(F.col("coords"), F.array(*(F.lit(float(x)) for x in query)), dimension(rows))
    placed = numbered.withColumn("d", d).drop("coords").withColumnRenamed("window_start", "query_id")
    ranked = ranks.strictly_nearer(placed)
    found = ranks.expected_rank(ranked) if score == "expected" else ranks.median_rank(ranked)
    return exact.rank_topk(found, k).withColumnRenamed("query_id", "window_start")


def continuous_knn(stream: DataFrame, query: list[float], k: int, sink: Callable[[DataFrame, int], None], checkpoint: str, score: str = "expected", length: str = "1 day", available_now: bool = True):
    """Start a query that hands each closed window's answer to ``sink``.

    ``stream`` has window_start, window_end, object_id, coords.  Each object's events in a window are state until the
    watermark passes the window's end; then the whole window comes out at once (append mode) and is ranked as a batch.
    """
    state = stream.groupBy(F.window("event_time_", length).alias("win_"), "object_id") if "event_time_" in stream.columns else None
    if state is None:
        raise ValueError("pass the stream through closed_windows first")
    closed = state.agg(F.collect_list("coords").alias("all_"))  # one object in one window

    def run(batch: DataFrame, number: int) -> None:
        rows = batch.select(F.col("win_.start").alias("window_start"), "object_id", F.explode("all_").alias("coords"))
        if not rows.isEmpty():
            sink(window_knn(rows, query, k, score), number)

    writer = closed.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(run)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def closed_windows(events: DataFrame, object_column: str, coords: list[Column], ts: str, watermark: str, event_id: str | None = None) -> DataFrame:
    """A stream of object_id, coords, event_time_ ready for ``continuous_knn``."""
    rows = events.withWatermark(ts, watermark)
    if event_id is not None:
        rows = rows.dropDuplicatesWithinWatermark([event_id])
    return rows.select(F.col(object_column).cast("long").alias("object_id"), F.array(*coords).alias("coords"), F.col(ts).alias("event_time_"))
