"""Cells and hot runs from a stream of accesses."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

import pandas as pd


def stream_cells(events: DataFrame, time: str, lun: Column, extent: Column, pattern: Column, cycle: str = "15 minutes", watermark: str = "1 hour") -> DataFrame:
    """start, lun, extent, pattern, cnt of closed cycles; rows later than the watermark are dropped (Spark counts them)."""
    keyed = events.where(F.col(time).isNotNull()).withWatermark(time, watermark)
    return keyed.groupBy(F.window(time, cycle).alias("w"), lun.alias("lun"), extent.cast("long").alias("extent"), pattern.alias("pattern")).agg(F.count("*").cast("double").alias("cnt")).select(F.col("w.start").alias("start"), "lun", "extent", "pattern", "cnt")


def stream_sliding(events: DataFrame, time: str, pattern: Column, length: str = "24 hours", step: str = "1 hour", watermark: str = "1 hour") -> DataFrame:
    keyed = events.withWatermark(time, watermark)
    return keyed.groupBy(F.window(time, length, step).alias("w"), pattern.alias("pattern")).agg(F.count("*").alias("n"), F.approx_count_distinct("user_id").alias("extents")).select(F.col("w.start").alias("start"), "pattern", "n", "extents")


def stream_sessions(events: DataFrame, time: str, key: str, gap: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    """Episodes of an address: activity without a pause longer than gap."""
    return events.withWatermark(time, watermark).groupBy(F.session_window(time, gap).alias("w"), key).agg(F.count("*").alias("n")).select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def stream_distinct(events: DataFrame, time: str, keys: list[str], watermark: str = "1 hour") -> DataFrame:
    return events.withWatermark(time, watermark).dropDuplicatesWithinWatermark(keys)


def stream_pairs(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: right follows left on the same key within the interval."""
    a, b = left.withWatermark(left_time, within).alias("a"), right.withWatermark(right_time, within).alias("b")
    return a.join(b, F.expr(f"a.{key} = b.{key} AND b.{right_time} >= a.{left_time} AND b.{right_time} <= a.{left_time} + INTERVAL {within}"))


def stream_hot_runs(cells: DataFrame, threshold: float, cycle_seconds: int) -> DataFrame:
    """lun, extent, pattern, start, run: length of the present run of hot cycles; state of idle addresses times out."""

    def step(key: tuple, frames, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        last, run = state.get if state.exists else (None, 0)
        rows = pd.concat(list(frames)).sort_values("start")
        out = []
        for start, cnt in zip(rows["start"], rows["cnt"], strict=True):
            second = int(start.timestamp())
            run = (run + 1 if last is not None and second - last == cycle_seconds else 1) if cnt >= threshold else 0
            last = second
            out.append((*key, start, run))
        state.update((last, run))
        state.setTimeoutDuration(24 * 3600 * 1000)
        yield pd.DataFrame(out, columns=["lun", "extent", "pattern", "start", "run"])

    return cells.groupBy("lun", "extent", "pattern").applyInPandasWithState(step, "lun string, extent long, pattern string, start timestamp, run int", "last long, run int", "append", GroupStateTimeout.ProcessingTimeTimeout)


def run_available(df: DataFrame, path: str, checkpoint: str, each: Callable[[DataFrame, int], None] | None = None) -> StreamingQuery:
    """Run a stream over all that is there, into Parquet (or a function for each batch), and wait for its end."""
    writer = df.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).outputMode("append")
    query = writer.foreachBatch(each).start() if each else writer.format("parquet").option("path", path).start()
    query.awaitTermination()
    return query
