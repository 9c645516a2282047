"""Streaming forms: windowed histograms by cell, static zones, trajectories, and appends to a layout."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from stx.functions.sql import cell
from stx.operators.dataset import append_batch
from stx.operators.partition import Partitioner
from stx.types import Box


def event_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet", per_trigger: int = 1) -> DataFrame:
    """Event files of a folder as a stream of points; event times become instants, as watermarks need."""
    schema = spark.read.parquet(f"{folder}/{pattern}").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", pattern).option("maxFilesPerTrigger", per_trigger).parquet(folder)
    return raw.select(F.col("event_id").alias("fid"), "user_id", "event_type", (F.col("value") / 5.0).alias("x"), (F.col("user_id") % 100 + 0.5).alias("y"), F.col("ts").cast("timestamp").alias("t"))


def stream_histogram(points: DataFrame, grid: tuple[int, int], box: Box, window: str = "1 day", late: str = "1 hour", slide: str | None = None, session_gap: str | None = None) -> DataFrame:
    """(start, cx, cy, w): points by window and cell; rows later than the mark are dropped."""
    (nx, ny), (wx, wy) = grid, box.sides
    inside = points.where((F.col("x") >= box.lo[0]) & (F.col("x") <= box.hi[0]) & (F.col("y") >= box.lo[1]) & (F.col("y") <= box.hi[1]))
    span = F.session_window("t", session_gap) if session_gap else F.window("t", window, slide) if slide else F.window("t", window)
    out = inside.withWatermark("t", late).groupBy(span.alias("span"), cell(F.col("x"), box.lo[0], wx / nx, nx).alias("cx"), cell(F.col("y"), box.lo[1], wy / ny, ny).alias("cy")).agg(F.count(F.lit(1)).alias("w"))
    return out.select(F.col("span.start").alias("start"), "cx", "cy", "w")


def stream_zones(points: DataFrame, zones: DataFrame, grid: tuple[int, int], box: Box) -> DataFrame:
    """Points with the zone (half-open boxes) that holds them: a stream against static, broadcast cells.

    Zones are a reference table; their number is counted before they are broadcast.
    """
    (nx, ny), (wx, wy) = grid, box.sides
    if zones.count() > 100_000:
        raise ValueError("too many zones to broadcast: lay the points out with append_to_dataset and join in batches")
    cut = zones.withColumn("__cx", F.explode(F.sequence(cell(F.col("x0"), box.lo[0], wx / nx, nx), cell(F.col("x1"), box.lo[0], wx / nx, nx)))).withColumn("__cy", F.explode(F.sequence(cell(F.col("y0"), box.lo[1], wy / ny, ny), cell(F.col("y1"), box.lo[1], wy / ny, ny))))
    p = points.withColumns({"cx": cell(F.col("x"), box.lo[0], wx / nx, nx), "cy": cell(F.col("y"), box.lo[1], wy / ny, ny)})
    inside = (F.col("x") >= F.col("x0")) & (F.col("x") < F.col("x1")) & (F.col("y") >= F.col("y0")) & (F.col("y") < F.col("y1"))
    return p.join(F.broadcast(cut), (F.col("cx") == F.col("__cx")) & (F.col("cy") == F.col("__cy")) & inside).drop("__cx", "__cy", "cx", "cy")


class Trajectory(StatefulProcessor):
    """Length of each user's path so far: the state is the last point and the sum."""

    def init(self, handle) -> None:
        self.last = handle.getValueState("last", "x double, y double, t timestamp, length double, n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        x, y, t, length, n = self.last.get() if self.last.exists() else (None, None, None, 0.0, 0)
        d = pd.concat(list(rows)).sort_values(["t", "fid"])  # a trigger's rows of one user, whatever batches they came in
        for px, py, pt in zip(d.x, d.y, d.t):
            if x is not None:
                length += ((px - x) ** 2 + (py - y) ** 2) ** 0.5
            x, y, t, n = float(px), float(py), pt.to_pydatetime(), n + 1
        self.last.update((x, y, t, length, n))
        yield pd.DataFrame({"user_id": [key[0]], "length": [length], "n": [n]})

    def close(self) -> None:
        pass


def stream_trajectories(points: DataFrame) -> DataFrame:
    """(user_id, length, n), updated with each trigger."""
    return points.groupBy("user_id").transformWithStateInPandas(Trajectory(), "user_id long, length double, n long", "Update", "None")


def append_to_dataset(points: DataFrame, p: Partitioner, path: str, checkpoint: str):
    """Adds each micro-batch to a laid-out dataset."""
    return points.writeStream.foreachBatch(lambda df, _: append_batch(df, p, path)).option("checkpointLocation", checkpoint)


def run_now(df: DataFrame, checkpoint: str, mode: str = "complete") -> DataFrame:
    """What a query holds after all present input: through a memory table."""
    spark = df.sparkSession
    name = f"stx_stream_{abs(hash(checkpoint))}"
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)
