"""Structured Streaming: windowed features, and coresets that grow with a stream.

A stream keeps at most k points for each window and shard, by doubling a radius, so that the error does
not grow with the number of micro-batches; late rows beyond the watermark are dropped by Spark, and a
micro-batch that is repeated gives the same state.  Merging the windows' picks is the ordinary merge step.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from farspread.functions.metrics import check_metric


def windowed_features(events: DataFrame, width: str = "1 day", delay: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start, event_type, n, cents) of tumbling (or sliding) windows over (ts, event_type, value)."""
    stamped = events.withColumn("at", F.to_timestamp(F.col("ts").cast("string"))).withWatermark("at", delay)
    window = F.window("at", width, slide) if slide else F.window("at", width)
    return stamped.groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(F.floor(F.col("value") * 100).cast("bigint")).alias("cents")).select(
        F.col("w.start").alias("start"), "event_type", "n", "cents"
    )


def doubling(ids: np.ndarray, coords: np.ndarray, centers: list[tuple[int, int]], reach: int, k: int, metric) -> tuple[list[tuple[int, int]], int]:
    """Add points to at most k centers that are pairwise more than `reach` apart, every point seen within 2 * reach.

    Where there are k + 1, any k points leave a radius of reach / 2 at least; reach is doubled (at first it
    becomes the least distance) and centers within it of an earlier one go.  So the centers are within a
    factor of 8 of the best k however many batches there were.
    """
    near = lambda c, x: int(metric.block(metric.pack(pa.array([v for _, v in c], pa.int64())), metric.pack(pa.array([x], pa.int64()))).min()) if c else None
    for i in np.argsort(ids, kind="stable"):
        point = (int(ids[i]), int(coords[i]))
        d = near(centers, point[1])
        if d is not None and d <= reach:
            continue
        centers = [*centers, point]
        while len(centers) > k:
            if reach == 0:
                x = metric.pack(pa.array([v for _, v in centers], pa.int64()))
                gaps = metric.block(x, x)
                reach = int(gaps[np.triu_indices(len(centers), 1)].min())
            else:
                reach *= 2
            kept: list[tuple[int, int]] = []
            for c in centers:
                gap = near(kept, c[1])
                if gap is None or gap > reach:
                    kept.append(c)
            centers = kept
    return centers, reach


def stream_coreset(points: DataFrame, k: int, metric: str = "abs1d", width: str = "1 day", delay: str = "1 hour") -> DataFrame:
    """(start_us, shard, rank, id, coord, reach) of a stream of (at TIMESTAMP, shard INT, id BIGINT, coord BIGINT).

    Every trigger emits the current centers of the windows it touched (update mode); every point of the
    window so far is within 2 * reach of one.  The state of a window is its at most k centers and goes
    once the watermark has passed the window.
    """
    m = check_metric(metric)
    if m.kind != "scalar":
        raise ValueError("stream_coreset keeps scalar coordinates")

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        ids, coords, reach = state.get if state.exists else ([], [], 0)
        centers = list(zip(ids, coords))
        for b in batches:
            centers, reach = doubling(b["id"].to_numpy(), b["coord"].to_numpy(), centers, reach, k, m)
        ids, coords = [i for i, _ in centers], [c for _, c in centers]
        state.update((ids, coords, reach))
        end = int(key[0]) // 1000 + int(pd.Timedelta(width).total_seconds() * 1000)
        state.setTimeoutTimestamp(max(end, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"start_us": [int(key[0])] * len(ids), "shard": [int(key[1])] * len(ids), "rank": range(1, len(ids) + 1), "id": ids, "coord": coords, "reach": [reach] * len(ids)})

    late = points.withWatermark("at", delay).withColumn("start_us", F.unix_micros(F.window("at", width)["start"]))
    return late.groupBy("start_us", "shard").applyInPandasWithState(
        step, "start_us bigint, shard int, rank int, id bigint, coord bigint, reach bigint", "ids array<bigint>, coords array<bigint>, reach bigint", "update", GroupStateTimeout.EventTimeTimeout
    )


def save_latest(folder: str):
    """A foreachBatch sink that is idempotent: each batch id has a folder of its own."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/batch={batch_id}")

    return write


def read_latest(spark: SparkSession, folder: str) -> DataFrame:
    """What save_latest keeps, reduced to the last batch that touched each window and shard."""
    every = spark.read.parquet(folder)
    last = every.groupBy("start_us", "shard").agg(F.max("batch").alias("batch"))
    return every.join(last, ["start_us", "shard", "batch"]).drop("batch")
