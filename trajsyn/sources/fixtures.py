"""Trajectory tables derived from the given tables by integer arithmetic, the same in every engine."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .tables import read_table

EVENTS_WORLD, EVENTS_V1 = 64_000, 2_000
WIDE_WORLD = 640_000
ORDERS_WORLD, ORDERS_V1 = 200_000, 1_000
EAST, WEST, NORTH, SOUTH = (0, 1, 7), (3, 4, 5), (1, 2, 3), (5, 6, 7)


def _fold(raw: Column, world: int) -> Column:
    a = F.pmod(raw, F.lit(2 * world))
    return F.when(a < world, a).otherwise(2 * world - 1 - a)


def _walk(rows: DataFrame, order: list[str], world: int) -> DataFrame:
    """rows(uid, s, turn, ...) -> with x, y: headings are running sums of turns, positions running sums of steps."""
    w = W.partitionBy("uid").orderBy(*order).rowsBetween(W.unboundedPreceding, 0)
    out = rows.withColumn("h", F.pmod(F.col("uid") % 8 + F.sum("turn").over(w), F.lit(8)))
    h, s = F.col("h"), F.col("s")
    dx = F.when(h.isin(*EAST), s).when(h.isin(*WEST), -s).otherwise(0)
    dy = F.when(h.isin(*NORTH), s).when(h.isin(*SOUTH), -s).otherwise(0)
    out = out.withColumns({"dx": dx, "dy": dy})
    x = F.sum("dx").over(w) + F.pmod(F.col("uid") * 7919, F.lit(world))
    y = F.sum("dy").over(w) + F.pmod(F.col("uid") * 104729, F.lit(world))
    return out.withColumns({"x": _fold(x, world).cast("long"), "y": _fold(y, world).cast("long")})


def event_points(spark: SparkSession, sf_dir: str, world: int = EVENTS_WORLD) -> DataFrame:
    """uid, ts, event_id, x, y: the walk of each user, not split into trips."""
    k = F.get_json_object("props", "$.k").cast("int")
    ev = read_table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "value", "props"]).select(
        F.col("user_id").alias("uid"),
        "ts",
        "event_id",
        F.round(F.col("value") * 100).cast("long").alias("s"),
        F.when(k < 15, -1).when(k < 30, 1).otherwise(0).alias("turn"),
    )
    return _walk(ev, ["ts", "event_id"], world).select("uid", "ts", "event_id", "x", "y")


def traj_events(spark: SparkSession, sf_dir: str, world: int = EVENTS_WORLD) -> DataFrame:
    """uid, tid (7-day bucket), pos, x, y: short trips."""
    pts = event_points(spark, sf_dir, world)
    pts = pts.withColumn("tid", F.floor(F.datediff(F.col("ts").cast("date"), F.lit("1970-01-01").cast("date")) / 7).cast("long"))
    w = W.partitionBy("uid", "tid").orderBy("ts", "event_id")
    return pts.select("uid", "tid", F.row_number().over(w).alias("pos"), "x", "y")


def _orders(spark: SparkSession, sf_dir: str, by_year: bool) -> DataFrame:
    li = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_discount", "l_returnflag", "l_shipdate"])
    orders = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate"])
    k = F.round(F.col("l_discount") * 100).cast("int")
    times = F.when(F.col("l_returnflag") == "N", 1).when(F.col("l_returnflag") == "A", 2).otherwise(6)
    rows = li.join(orders, li.l_orderkey == orders.o_orderkey).select(
        F.col("o_custkey").alias("uid"),
        F.when(F.lit(by_year), F.year("o_orderdate")).otherwise(0).cast("long").alias("tid"),
        "l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey",
        (F.round(F.col("l_quantity") * 100).cast("long") * times).alias("s"),
        F.when(k <= 1, -1).when(k <= 3, 1).otherwise(0).alias("turn"),
    )
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    w = W.partitionBy("uid", "tid").orderBy(*order)
    return _walk(rows, order, ORDERS_WORLD).select("uid", "tid", F.row_number().over(w).alias("pos"), "x", "y")


def traj_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """uid, tid = 0, pos, x, y: one long trip for each customer."""
    return _orders(spark, sf_dir, False)


def traj_orders_year(spark: SparkSession, sf_dir: str) -> DataFrame:
    """uid, tid = year of the order, pos, x, y: several trips for each customer."""
    return _orders(spark, sf_dir, True)


def seq_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """uid, pos, sym: the event types of each user in order of time."""
    ev = read_table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return ev.select(F.col("user_id").alias("uid"), F.row_number().over(w).alias("pos"), F.col("event_type").alias("sym"))


def anchors_emb(spark: SparkSession, sf_dir: str) -> DataFrame:
    """anchor, ax, ay: an anchor for each label, the mean of its vectors' first two components."""
    e = read_table(spark, sf_dir, "embeddings", ["vec_id", "embedding", "label"])
    return e.groupBy(F.col("label").alias("anchor")).agg(F.avg(F.col("embedding")[0].cast("double")).alias("ax"), F.avg(F.col("embedding")[1].cast("double")).alias("ay"))


def emb_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read_table(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    return e.select("vec_id", F.col("embedding")[0].cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"))


def individual_dim(spark: SparkSession, sf_dir: str) -> DataFrame:
    """uid, segment, nation, region of each customer."""
    c = read_table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey", "c_mktsegment"])
    n = read_table(spark, sf_dir, "nation", ["n_nationkey", "n_name", "n_regionkey"])
    r = read_table(spark, sf_dir, "region", ["r_regionkey", "r_name"])
    return c.join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey).select(F.col("c_custkey").alias("uid"), F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("nation"), F.col("r_name").alias("region"))


#: The example walk, in cells of grid 1.
EXAMPLE_WALK = [(6, 0), (8, 0), (8, 2), (10, 2), (14, 2), (16, 2), (20, 2), (24, 4), (24, 6), (26, 6), (26, 8), (26, 10), (28, 12)]


def example_walk(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(1, 0, i + 1, x, y) for i, (x, y) in enumerate(EXAMPLE_WALK)], "uid long, tid long, pos int, x long, y long")
