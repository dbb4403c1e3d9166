"""Structured Streaming around the pool: windowed estimates over arriving events, queries served by prepared samples."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..rng import uniform01


def _timed(events: DataFrame, late: str) -> DataFrame:
    """Event time as watermarks need it; zoneless times are read in the session's zone."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return timed.withWatermark("ts", late) if events.isStreaming else timed


def windowed_estimate(events: DataFrame, window: Column, rate: float, seed: int, late: str = "1 hour") -> DataFrame:
    """Counts and value sums (cents) by window and type, estimated from a hash sample of events at ``rate``; late rows drop past the watermark.

    The draw is a function of event_id, so a stream and a batch over the same events give equal results.
    """
    kept = _timed(events, late)
    picked = kept.where(uniform01([F.col("event_id")], seed, "stream") < rate)
    sums = picked.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
    return sums.select(F.col("w.start").alias("start"), "event_type", (F.col("n") / rate).alias("n_estimate"), (F.col("cents") / rate).alias("cents_estimate"))


def tumbling(width: str = "1 hour") -> Column:
    return F.window("ts", width)


def sliding(width: str = "2 hours", step: str = "1 hour") -> Column:
    return F.window("ts", width, step)


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Events of each user's sessions."""
    kept = _timed(events, late)
    grouped = kept.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return grouped.select("user_id", F.col("w.start").alias("start"), "n")


def serve(query_stream: DataFrame, reply: Callable[[str], DataFrame], folder: str, checkpoint: str):
    """Answers a stream of (query_id, name): each micro-batch claims a sample a query; answers are appended to ``folder``.

    ``reply`` maps a name to its answer, say by ``online.answer``. A batch that is repeated after a failure claims new samples, never old ones.
    """

    def answer_batch(batch: DataFrame, _: int) -> None:
        for row in batch.orderBy("query_id").toLocalIterator():  # a few rows: clients' queries, not data
            reply(row["name"]).withColumn("query_id", F.lit(row["query_id"])).write.mode("append").parquet(f"{folder}/{row['name']}")

    return query_stream.writeStream.foreachBatch(answer_batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
