"""Streaming twins: behaviour counts, trips and deduplication over a stream of readings or route steps."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute.operators.search import dijkstra_batch
from prefroute.sources.io import read_model


def dedup_readings(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["rid"])


def stream_behaviors(steps: DataFrame, window: str = "1 hour", late: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Appearances (seg, window, f) of steps (seg, ts) in tumbling or sliding windows."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return steps.withWatermark("ts", late).groupBy(w, "seg").agg(F.count(F.lit(1)).alias("f")).select(F.col("window.start").alias("start"), "seg", "f")


def stream_trips(stream: DataFrame, gap: str = "12 hours", late: str = "1 hour") -> DataFrame:
    """Closed trips (user, start, end, n) by session windows; a trip comes out once the watermark has passed it."""
    return stream.withWatermark("ts", late).groupBy("user", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n")).select("user", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def open_trips(stream: DataFrame, gap_s: float = 43200, late: str = "1 hour") -> DataFrame:
    """Closed trips (user, start, end, n) from a state of open ones. Readings (user, ts) may come in any order within `late`: a
    reading joins, extends or connects open trips, and a trip comes out when the watermark is gap_s past its end, by a reading of
    its user or by a timer. What is later than the watermark is left out."""
    gap = pd.Timedelta(seconds=gap_s)

    def step(key, frames, state):
        trips = [list(x) for x in zip(*state.get, strict=True)] if state.exists else []
        passed = pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
        for pdf in frames:
            trips += [[ts.value // 1000, ts.value // 1000, 1] for ts in pdf.ts if ts >= passed]
        whole: list[list[int]] = []
        for start, end, n in sorted(trips):
            if whole and start - whole[-1][1] <= gap.value // 1000:
                whole[-1] = [whole[-1][0], max(whole[-1][1], end), whole[-1][2] + n]
            else:
                whole.append([start, end, n])
        over = [t for t in whole if pd.Timestamp(t[1], unit="us") + gap < passed]
        still = [t for t in whole if pd.Timestamp(t[1], unit="us") + gap >= passed]
        if still:
            state.update(tuple(list(x) for x in zip(*still, strict=True)))
            state.setTimeoutTimestamp(max(still[0][1] // 1000 + int(gap_s * 1000), state.getCurrentWatermarkMs()) + 1)
        elif state.exists:
            state.remove()
        yield pd.DataFrame({"user": [key[0]] * len(over), "start": pd.to_datetime([t[0] for t in over], unit="us"), "end": pd.to_datetime([t[1] for t in over], unit="us"), "n": [t[2] for t in over]})

    readings = stream.select("user", "ts").withWatermark("ts", late)
    kind = readings.schema["user"].dataType.simpleString()
    return readings.groupBy("user").applyInPandasWithState(step, f"user {kind}, start timestamp, end timestamp, n bigint", "starts array<bigint>, ends array<bigint>, ns array<bigint>", "append", "EventTimeTimeout")


def answer_queries(spark, model: str, segments: DataFrame, target: str, alpha: float = 1e-5):
    """For foreachBatch on a stream of queries (qid, user, o, d, t): routes by a written model, of which a batch reads the
    buckets and intervals of its queries only. A repeated batch replaces itself."""

    def write(batch: DataFrame, batch_id: int) -> None:
        dijkstra_batch(read_model(batch.sparkSession, model, batch), segments, batch, alpha).write.mode("overwrite").parquet(f"{target}/batch={batch_id}")

    return write


def with_network(stream: DataFrame, segments: DataFrame) -> DataFrame:
    return stream.join(segments, "seg")


def merge_counts(target: str):
    """For foreachBatch: batch counts appended under their batch id, so that a repeated batch replaces itself."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{target}/batch={batch_id}")

    return write


def total_counts(spark, target: str) -> DataFrame:
    return spark.read.parquet(target).groupBy("seg").agg(F.sum("f").alias("f"))
