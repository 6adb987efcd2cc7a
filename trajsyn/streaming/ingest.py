"""Streams of points: trips by gaps, cell densities, and the mapping with constant state per trip.  Output is raw, unreleased data."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.grid import Hierarchy, cell

POINT = "uid long, ts timestamp, x long, y long"


def read_points(spark: SparkSession, path: str, schema: str = POINT, late: str = "1 day", files_per_trigger: int = 100) -> DataFrame:
    """A stream over a folder of Parquet point files; exact repeats inside the watermark are dropped."""
    df = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return df.withWatermark("ts", late).dropDuplicatesWithinWatermark(["uid", "ts", "x", "y"])


def trips(points: DataFrame, gap: str = "12 hours") -> DataFrame:
    """uid, start, end, points: sessions of each individual; late rows beyond the watermark are dropped and counted by the engine."""
    s = points.groupBy("uid", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("points"))
    return s.select("uid", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "points")


def density(points: DataFrame, v: int, window: str = "1 day", slide: str | None = None) -> DataFrame:
    """Points by cell and tumbling or sliding window."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    d = points.groupBy(w, cell("x", v).alias("cx"), cell("y", v).alias("cy")).agg(F.count(F.lit(1)).alias("points"))
    return d.select(F.col("window.start").alias("start"), "cx", "cy", "points")


def map_online(points: DataFrame, hr: Hierarchy) -> DataFrame:
    """uid, ts, x, y, rs: each point with the grid of the step that ends at it.

    State of an individual: the current grid and its last two points; a batch's points are taken in order of time.
    """
    sides = [hr.side(r) for r in hr.grids]

    def advance(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        g, x1, y1, x2, y2 = state.get if state.exists else (0, 0, 0, 0, 0)
        rows = []
        for p in pd.concat(list(batches)).sort_values(["ts", "x", "y"]).itertuples():
            if g:
                fine = next((r for r, v in zip(hr.grids, sides) if abs(p.x // v - x1 // v) <= 1 and abs(p.y // v - y1 // v) <= 1), hr.m)
                v = sides[g - 1]
                same = p.x // v == x1 // v == x2 // v and p.y // v == y1 // v == y2 // v
                g = fine if fine >= g or same else g
                x2, y2 = x1, y1
            else:
                g, x2, y2 = 1, int(p.x), int(p.y)
            x1, y1 = int(p.x), int(p.y)
            rows.append((key[0], p.ts, x1, y1, g))
        state.update((g, x1, y1, x2, y2))
        yield pd.DataFrame(rows, columns=["uid", "ts", "x", "y", "rs"])

    return points.groupBy("uid").applyInPandasWithState(advance, "uid long, ts timestamp, x long, y long, rs int", "g int, x1 long, y1 long, x2 long, y2 long", "append", "NoTimeout")
