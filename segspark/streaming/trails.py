"""Streams of events as lines: joins with a static index, state per user, windows, and block counts that only grow."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.morton import block_of
from ..operators.distance_join import quad_leaf_pairs
from ..operators.quadtree import QuadIndex

EVENT_SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
LINE_SCHEMA = "line_id long, x1 long, y1 long, x2 long, y2 long, theme string"


def event_stream(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def points(events: DataFrame, t0_us: int, t1_us: int, top: float) -> DataFrame:
    """Events as grid points; the ranges of time and value are fixed beforehand, as a stream has no maximum."""
    us = F.unix_micros("ts")
    x = F.floor((us - t0_us).cast("decimal(30,0)") * 16383 / (t1_us - t0_us)).cast("long")
    return events.select("event_id", "user_id", "ts", us.alias("us"), "event_type", x.alias("x"), F.floor(F.col("value") * 16383 / F.lit(top)).cast("long").alias("y"))


def lines_of_users(at: DataFrame) -> DataFrame:
    """A line from each user's previous point to the present one; the last point is kept as state."""

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values(["us", "event_id"])
        last = state.get if state.exists else None
        out = []
        for r in rows.itertuples():
            if last is not None and (last[0], last[1]) != (r.x, r.y):
                out.append((r.event_id, last[0], last[1], r.x, r.y, r.event_type))
            last = (int(r.x), int(r.y))
        state.update(last)
        yield pd.DataFrame(out, columns=["line_id", "x1", "y1", "x2", "y2", "theme"])

    return at.groupBy("user_id").applyInPandasWithState(step, LINE_SCHEMA, "x long, y long", "append", GroupStateTimeout.NoTimeout)


def join_stream(lines: DataFrame, index: QuadIndex, r: int, out: str, checkpoint: str):
    """Arriving lines against a static index; each micro-batch has a folder of its own in ``out``, which a replay of the batch writes anew."""

    def each(batch: DataFrame, number: int) -> None:
        quad_leaf_pairs(batch, index, r).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return lines.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Events and their mean value by type, in tumbling or sliding windows; later ones than ``late`` are dropped."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(window, "event_type").agg(F.count("*").alias("n"), F.avg("value").alias("mean_value"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def distinct_events(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def block_counts(at: DataFrame, level: int = 5) -> DataFrame:
    """Points per block so far, for output mode update: a count only grows, so a block that has to split stays split."""
    return at.groupBy(block_of(F.col("x"), F.lit(level)).alias("bx"), block_of(F.col("y"), F.lit(level)).alias("by")).agg(F.count("*").alias("n"))
