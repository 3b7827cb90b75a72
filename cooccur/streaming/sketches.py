"""Sketches of a stream, and windows of its events.

A growing collection has no fixed 1..D, so documents get 63-bit hash priorities
instead of ranks; the smallest priorities of a word are its sketch at any time.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from cooccur import shipped

STATE = "f long, heap array<long>"
OUTPUT = "term string, f long, ids array<long>"


def priority(doc_id: Column, seed: int) -> Column:
    """A 63-bit hash of the id: the stream's stand-in for a random number."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), doc_id.cast("string")), 1)


def prioritised(inc: DataFrame, seed: int = 7) -> DataFrame:
    return inc.select("term", priority(F.col("doc_id"), seed).alias("rid"))


def batch_sketch(inc: DataFrame, s: int, seed: int = 7) -> DataFrame:
    """term, f, ids of a complete collection under priorities: what a drained stream must equal."""
    rows = prioritised(inc, seed)
    from cooccur.functions.sql import bottom_s_native

    return rows.groupBy("term").agg(F.count("*").alias("f")).join(bottom_s_native(rows, s), "term").select("term", "f", "ids")


def streamed_sketch(inc: DataFrame, s: int, seed: int = 7) -> DataFrame:
    """term, f, ids after each micro-batch (update mode). State is a count and s numbers a word, whatever arrives.

    The source must deliver a document once; replays are removed before, with dropDuplicatesWithinWatermark.
    """

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        f, heap = state.get if state.exists else (0, [])
        heap = list(heap)
        for frame in frames:
            f += len(frame)
            heap = sorted({*heap, *frame["rid"].tolist()})[:s]
        state.update((f, heap))
        yield pd.DataFrame({"term": [key[0]], "f": [f], "ids": [heap]})

    rows = shipped(prioritised(inc, seed))
    return rows.groupBy("term").applyInPandasWithState(update, OUTPUT, STATE, "update", GroupStateTimeout.NoTimeout)


def as_events(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Events with a TIMESTAMP and a watermark; the stored type has no time zone, which watermarks reject."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def tumbling(events: DataFrame, width: str = "1 hour") -> DataFrame:
    return _windowed(events, F.window("ts", width))


def sliding(events: DataFrame, width: str = "1 hour", step: str = "15 minutes") -> DataFrame:
    return _windowed(events, F.window("ts", width, step))


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Sessions of a user: start, end, events. An event exactly a gap after the one before it begins a new session.

    Spark's windows also merge where they only touch, so they are a microsecond shorter than the gap.
    """
    grouped = events.groupBy(F.session_window("ts", f"{gap} -1 microseconds").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return grouped.select(F.col("w.start").alias("start"), (F.col("w.end") + F.expr("INTERVAL 1 MICROSECOND")).alias("end"), "user_id", "n")


def _windowed(events: DataFrame, window: Column) -> DataFrame:
    """Per window and event type, how many events and (approximately) how many users."""
    grouped = events.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"))
    return grouped.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n")


def merge_batches(path: str, s: int):
    """For foreachBatch: fold each batch's sketches into the table at `path`, versioned by batch so that replays agree."""

    def fold(batch: DataFrame, epoch: int) -> None:
        from cooccur.operators.sketch import merge_sketches

        spark = batch.sparkSession
        new = batch.groupBy("term").agg(F.count("*").alias("f"), F.slice(F.sort_array(F.collect_set("rid")), 1, s).alias("ids"))
        if epoch:
            old = spark.read.parquet(f"{path}/{epoch - 1}")
            new = merge_sketches(old, new, s).select("term", "f", "ids")
        new.write.mode("overwrite").parquet(f"{path}/{epoch}")

    return fold
