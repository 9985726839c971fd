"""Uploads as a stream: one micro-batch is one upload; the update counter makes reruns harmless."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemark.plans.engine import GrowingEngine


def run_stream(stream: DataFrame, engine: GrowingEngine, checkpoint: str, available_now: bool = True):
    """Feeds every micro-batch to the engine. A batch that comes again after a failure is recognised by its number."""

    def take(batch: DataFrame, number: int) -> None:
        engine.ingest(batch, number)

    writer = stream.writeStream.foreachBatch(take).option("checkpointLocation", checkpoint)
    query = (writer.trigger(availableNow=True) if available_now else writer.trigger(processingTime="1 minute")).start()
    if available_now:
        query.awaitTermination()
    return query


def once(stream: DataFrame, row_id: str, ts: str, within: str = "1 hour") -> DataFrame:
    """Rows that owners sent more than once, once. The watermark bounds the memory of ids, not what the store takes."""
    return stream.withWatermark(ts, within).dropDuplicatesWithinWatermark([row_id])


def tumbling(stream: DataFrame, ts: str, every: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window(ts, every).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sliding(stream: DataFrame, ts: str, size: str = "2 days", step: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window(ts, size, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def bursts(stream: DataFrame, ts: str, owner: str, gap: str = "6 hours") -> DataFrame:
    return stream.groupBy(F.session_window(ts, gap).alias("w"), owner).agg(F.count("*").alias("n")).select(owner, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def padded_uploads(stream: DataFrame, owner: str, row_id: str, size: int, timer: bool = True) -> DataFrame:
    """(owner, row_id, is_real): uploads of exactly `size` rows, the surplus kept as state for the next one.

    Every known owner uploads at every trigger, whether it has rows or not: a timer of one millisecond wakes those that sent nothing. An
    owner is known from its first row on; a row with a null id only makes it known. As a timer always has something to do, such a stream
    runs until it is stopped, by a processing-time trigger. timer=False is for streams that end with their input (available now): there an owner without rows in a trigger uploads nothing.
    """

    def pad(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        waiting = list(state.get[0]) if state.exists else []
        for f in frames:
            waiting += sorted(int(x) for x in f[row_id].dropna().tolist())
        now, waiting = waiting[:size], waiting[size:]
        state.update((waiting,))
        if timer:
            state.setTimeoutDuration(1)
        fill = size - len(now)
        yield pd.DataFrame({owner: [key[0]] * size, row_id: pd.array([*now, *[None] * fill], dtype="Int64"), "is_real": [True] * len(now) + [False] * fill})

    out = f"{owner} long, {row_id} long, is_real boolean"
    return stream.groupBy(owner).applyInPandasWithState(pad, out, "waiting array<long>", "append", "ProcessingTimeTimeout" if timer else "NoTimeout")
