"""Skylines of events in windows, in batch and as a stream; sessions; queries arriving as a stream.

A stream keeps, for each window, the skyline so far: rows that a kept row dominates can never come back, since rows only
arrive. State goes when the watermark has passed a window; rows later than that are dropped and counted by Spark
(numRowsDroppedByWatermark in the query's progress).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from skyreach.functions.arrays import skyline_mask
from skyreach.functions.scratch import new_path
from skyreach.operators.skyline import skyline_of
from skyreach.sources.space import PointSpace, scaled

DAY_US = 86_400_000_000


def event_points(events: DataFrame) -> DataFrame:
    """ts, id, x1 (value in cents), x2 (the longer props, the smaller)."""
    return events.select(F.col("ts").cast("timestamp").alias("ts"), F.col("event_id").alias("id"), scaled("value", 100).alias("x1"), (-F.length("props")).cast("long").alias("x2"))


def _day(start) -> F.Column:
    return F.floor(F.unix_micros(start) / DAY_US).cast("long")


def window_skylines(points: DataFrame, size: str, step: str | None = None) -> DataFrame:
    """(day, id, x1, x2): skyline of each tumbling or sliding window, named by the day it starts on."""
    w = F.window("ts", size, step) if step else F.window("ts", size)
    placed = points.select(w.alias("w"), "id", "x1", "x2").select(_day(F.col("w.start")).alias("day"), "id", "x1", "x2")
    return skyline_of(placed, ["day"], ["x1", "x2"])


def session_points(events: DataFrame, gap: str) -> DataFrame:
    """Bursts of a user as points: (user_id, start_us, x1 = events, x2 = cents). Works on streams with a watermark too."""
    s = events.select(F.col("ts").cast("timestamp").alias("ts"), "user_id", scaled("value", 100).alias("c"))
    g = s.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("x1"), F.sum("c").alias("x2"))
    return g.select("user_id", F.unix_micros(F.col("w.start")).alias("start_us"), "x1", "x2")


def _keep_skyline(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    if state.hasTimedOut:
        state.remove()
        return
    held = pd.DataFrame(dict(zip(("id", "x1", "x2"), state.get)), dtype=np.int64) if state.exists else pd.DataFrame({"id": [], "x1": [], "x2": []}, dtype=np.int64)
    rows = pd.concat([held, *[b[["id", "x1", "x2"]] for b in batches]], ignore_index=True).drop_duplicates()
    rows = rows[skyline_mask(rows[["x1", "x2"]].to_numpy(np.int64))].sort_values(["x1", "x2", "id"])
    state.update((rows["id"].tolist(), rows["x1"].tolist(), rows["x2"].tolist()))
    state.setTimeoutTimestamp(max(state.getCurrentWatermarkMs() + 1, (int(key[0]) + 2) * 86_400_000))
    yield rows.assign(day=int(key[0]))[["day", "id", "x1", "x2"]].astype(np.int64)


def running_skylines(stream: DataFrame, size: str, late: str = "2 days") -> DataFrame:
    """Stream of whole current skylines of the windows that an input batch touched; repeated events count once."""
    fresh = stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["id"])
    placed = fresh.select(F.window("ts", size).alias("w"), "ts", "id", "x1", "x2").select(_day(F.col("w.start")).alias("day"), "ts", "id", "x1", "x2")
    return placed.groupBy("day").applyInPandasWithState(_keep_skyline, "day long, id long, x1 long, x2 long", "ids array<long>, x1 array<long>, x2 array<long>", "update", GroupStateTimeout.EventTimeTimeout)


def write_updates(stream: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Each micro-batch to its own folder by batch id: written again on a retry, so a batch counts once."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.outputMode("update").option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(put).start()


def latest(spark: SparkSession, path: str) -> DataFrame:
    """The last state of each window."""
    rows = spark.read.option("basePath", path).parquet(path)
    last = rows.groupBy("day").agg(F.max("batch").alias("batch"))
    return rows.join(last, ["day", "batch"]).drop("batch")


def stream_skylines(spark: SparkSession, sf_dir: str, size: str, files_per_batch: int = 1) -> DataFrame:
    """The events table read as a stream to its end; then the final skylines."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    source = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", files_per_batch).parquet(sf_dir)
    out = new_path(spark)
    write_updates(running_skylines(event_points(source), size, "60 days"), out, f"{out}-state").awaitTermination()
    return latest(spark, out)


def continuous_reverse_skyline(queries: DataFrame, points: PointSpace, search: Callable[[PointSpace, DataFrame], DataFrame], path: str, checkpoint: str) -> StreamingQuery:
    """Arriving queries (qid, q1..) against a static set: each micro-batch is one batched search."""

    def answer(batch: DataFrame, number: int) -> None:
        search(points, batch).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return queries.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(answer).start()
