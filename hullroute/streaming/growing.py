"""Skylines of growing point sets. Members of a window merge with its new rows, so the state is its members only."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.dominance import undominated
from ..operators.linear import _linear_rows


def events_stream(spark: SparkSession, folder: str, schema, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)


def windowed_skyline(points: DataFrame, kind: str = "linear", window: str = "7 days", late: str = "1 hour") -> DataFrame:
    """window_start, event_type, c1, c2: for every window and type the members when the watermark has passed it.

    ``points``: ts, event_type, c1, c2. Rows later than the watermark are dropped by the engine and counted there.
    """
    pick = _linear_rows if kind == "linear" else undominated

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            rows = np.array(state.get[0], np.int64).reshape(-1, 2)
            state.remove()
            yield pd.DataFrame({"window_start": [key[0]] * len(rows), "event_type": key[1], "c1": rows[:, 0], "c2": rows[:, 1]})
            return
        held = np.array(state.get[0], np.int64).reshape(-1, 2) if state.exists else np.zeros((0, 2), np.int64)
        for p in parts:
            held = np.unique(np.concatenate([held, p[["c1", "c2"]].to_numpy(np.int64)]), axis=0)
            held = held[pick(held)]
        state.update((held.ravel().tolist(),))
        end = int(pd.Timestamp(key[2]).timestamp() * 1000)
        state.setTimeoutTimestamp(max(end, state.getCurrentWatermarkMs() + 1))

    timed = points.withWatermark("ts", late).withColumn("w", F.window("ts", window))
    keyed = timed.select("ts", F.col("w.start").alias("window_start"), "event_type", F.col("w.end").alias("window_end"), "c1", "c2")
    return keyed.groupBy("window_start", "event_type", "window_end").applyInPandasWithState(step, "window_start timestamp, event_type string, c1 long, c2 long", "members array<long>", "append", GroupStateTimeout.EventTimeTimeout)


def tumbling(points: DataFrame, size: str = "7 days", slide: str | None = None) -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return points.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.min("c1").alias("least")).select(F.col("w.start").alias("window_start"), "event_type", "n", "least")


def sessions(points: DataFrame, gap: str = "12 hours") -> DataFrame:
    return points.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"), F.min("c1").alias("least")).select(F.col("w.start").alias("session_start"), "user_id", "n", "least")


def deduplicated(points: DataFrame, key: str = "point_id", late: str = "1 hour") -> DataFrame:
    return points.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def entering(points: DataFrame, hull: DataFrame) -> DataFrame:
    """Stream-static join: rows that no member of the reference skyline (c1, c2 per event_type) dominates or equals."""
    ref = hull.select("event_type", F.col("c1").alias("h1"), F.col("c2").alias("h2")).groupBy("event_type").agg(F.collect_list(F.struct("h1", "h2")).alias("hull"))
    joined = points.join(F.broadcast(ref), "event_type", "left")
    return joined.where(~F.exists(F.coalesce("hull", F.array().cast("array<struct<h1:bigint,h2:bigint>>")), lambda h: (h["h1"] <= F.col("c1")) & (h["h2"] <= F.col("c2")))).drop("hull")


def apply_edge_updates(edges: DataFrame, updates: DataFrame) -> DataFrame:
    """The network after a batch of (src, dst, edge_id, cost) updates; used from ``foreachBatch``."""
    keys = ["src", "dst", "edge_id"]
    return edges.join(updates.select(*keys), keys, "left_anti").unionByName(updates.select(*edges.columns))
