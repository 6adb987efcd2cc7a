"""Regular trajectories from timed points: trip splits, linear interpolation, last known position."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def seconds(ts: str):
    """Seconds since 1970 of a timestamp with or without zone, read as UTC wall time."""
    c = F.col(ts).cast("timestamp_ntz")
    return (F.datediff(c.cast("date"), F.lit("1970-01-01").cast("date")).cast("long") * 86400 + F.hour(c) * 3600 + F.minute(c) * 60 + F.second(c)).cast("long")


def split_trips(df: DataFrame, by: str = "gap", gap: int = 86_400, bucket: int = 604_800, column: str = "tid") -> DataFrame:
    """df(uid, t, ...) with tid: a new trip after more than `gap` seconds, or by calendar buckets, or a given column."""
    if by == "bucket":
        return df.withColumn("tid", F.floor(F.col("t") / bucket).cast("long"))
    if by == "column":
        return df.withColumn("tid", F.col(column).cast("long"))
    w = W.partitionBy("uid").orderBy("t")
    fresh = F.coalesce((F.col("t") - F.lag("t").over(w) > gap), F.lit(False)).cast("int")
    return df.withColumn("__new", fresh).withColumn("tid", F.sum("__new").over(w.rowsBetween(W.unboundedPreceding, 0)).cast("long")).drop("__new")


def linear(df: DataFrame, every: int) -> DataFrame:
    """uid, t, x, y at the multiples of `every` seconds between the first and last point, on the line between neighbours.

    df(uid, t, x, y) with integer seconds; of points at the same second the last by (x, y) counts.  Coordinates
    are rounded down from exact integer quotients.
    """
    df = df.groupBy("uid", "t").agg(F.max(F.struct("x", "y")).alias("p")).select("uid", "t", "p.x", "p.y")
    w = W.partitionBy("uid").orderBy("t")
    df = df.withColumns({"t2": F.lead("t").over(w), "x2": F.lead("x").over(w), "y2": F.lead("y").over(w)})
    first = F.ceil(F.col("t") / every).cast("long")
    last = F.when(F.col("t2").isNull(), F.col("t")).otherwise(F.col("t2") - 1)
    last = F.floor(last / every).cast("long")
    ticks = F.when(last >= first, F.sequence(first, last)).otherwise(F.array().cast("array<bigint>"))
    at = df.select("*", F.explode(ticks).alias("k")).withColumn("at", F.col("k") * every)

    def on_line(a: str, b: str):
        gain = (F.col(b) - F.col(a)) * (F.col("at") - F.col("t"))
        span = F.col("t2") - F.col("t")
        return F.when(F.col("t2").isNull(), F.col(a)).otherwise(F.col(a) + ((gain - F.pmod(gain, span)) / span).cast("long"))

    return at.select("uid", F.col("at").alias("t"), on_line("x", "x2").alias("x"), on_line("y", "y2").alias("y"))


def last_known(points: DataFrame, asks: DataFrame) -> DataFrame:
    """uid, t, x, y: the last point of the individual at or before each asked (uid, t); null before the first.

    An as-of join without pairs: both sides in one order of time, points first, and a running last value.
    """
    p = points.select("uid", "t", F.lit(0).alias("ask"), F.struct("x", "y").alias("p"))
    q = asks.select("uid", "t", F.lit(1).alias("ask"), F.lit(None).cast(p.schema["p"].dataType).alias("p"))
    w = W.partitionBy("uid").orderBy("t", "ask", "p").rowsBetween(W.unboundedPreceding, 0)
    both = p.unionByName(q).withColumn("p", F.last("p", ignorenulls=True).over(w))
    return both.where("ask = 1").select("uid", "t", "p.x", "p.y")
