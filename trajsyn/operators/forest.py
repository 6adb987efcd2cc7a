"""Forests of prefix trees as tables: counts, weights, transition probabilities, shapes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.grid import Hierarchy
from ..functions.privacy import uniform
from .mapping import TRIP, grams, map_trajectories, segments

KEY = ["rs", "level", "start", "first", "moves", "tail"]


def build(traj: DataFrame, hr: Hierarchy, k: int, weighting: str = "per_individual", **mapping) -> DataFrame:
    """KEY, cnt, weight of every observed node: map, cut into segments, count grams."""
    return count(segments(map_trajectories(traj, hr, **mapping), hr), k, weighting)


def count(tokens: DataFrame, k: int, weighting: str = "per_individual", seed: int | None = 0) -> DataFrame:
    """KEY, cnt, weight from tokens.

    weighting: 'count' weighs each occurrence 1; 'per_individual' 1 / L, L being the individual's symbols at
    level 1 over all trips, so that an individual weighs at most 1 on each level; 'truncate:l' keeps the first l
    cells of each individual, 'sample:l' the grams that open at l symbols of each individual, drawn in the order of
    a keyed hash (the refused alternatives, weight 1 each); 'scale:l' draws nothing and weighs all by min(1, l / L).
    Grams are first summed inside the tasks; what is shuffled are distinct nodes by task and individual weight.
    """
    if weighting.startswith("truncate:"):
        w = W.partitionBy("uid").orderBy(*TRIP[1:], "seg", "i")
        tokens = tokens.withColumn("__n", F.row_number().over(w)).where(F.col("__n") <= int(weighting[9:])).drop("__n")
    g = grams(tokens, k, places=weighting.startswith("sample:"))
    if weighting.startswith("sample:"):
        at = ["uid", *TRIP[1:], "seg", "i", "opens"]
        g = g.withColumn("opens", (F.col("start") > 0).cast("int"))
        drawn = W.partitionBy("uid").orderBy(uniform(at, seed), *at)
        symbols = g.where("level = 1").select(*at).withColumn("__n", F.row_number().over(drawn)).where(F.col("__n") <= int(weighting[7:]))
        g = g.join(symbols.select(*at), at, "left_semi").withColumn("w", F.lit(1.0))
    elif weighting.startswith("scale:"):
        seen = g.where("level = 1").groupBy("uid").agg(F.count(F.lit(1)).alias("__all"))
        g = g.join(seen, "uid").withColumn("w", F.least(F.lit(1.0), F.lit(float(weighting[6:])) / F.col("__all"))).drop("__all")
    elif weighting == "per_individual":
        length = tokens.groupBy("uid").agg((F.count(F.lit(1)) + F.count_if(F.col("i") == 1)).alias("__all"))
        g = g.join(length, "uid").withColumn("w", 1.0 / F.col("__all")).drop("__all")
    else:
        g = g.withColumn("w", F.lit(1.0))
    return g.groupBy(*KEY).agg(F.count(F.lit(1)).alias("cnt"), F.sum("w").alias("weight"))


def root_counts(forest: DataFrame) -> DataFrame:
    """rs, cnt, weight: the sums of level 1, which are the roots' counts."""
    return forest.where("level = 1").groupBy("rs").agg(F.sum("cnt").alias("cnt"), F.sum("weight").alias("weight"))


def with_parent(nodes: DataFrame) -> DataFrame:
    """Adds p_start, p_first, p_moves: the parent's key on the level above (0, -1, 0: the root)."""
    cells = F.col("level") - (F.col("start") > 0).cast("int") - (F.col("tail") >= 0).cast("int")
    short = (F.col("tail") < 0) & (cells == 1)
    lone = (F.col("tail") < 0) & (cells == 0)
    return nodes.withColumns({
        "p_start": F.when(lone, 0).otherwise(F.col("start")),
        "p_first": F.when(lone | short, F.lit(-1).cast("long")).otherwise(F.col("first")),
        "p_moves": F.when(F.col("tail") >= 0, F.col("moves")).otherwise(F.shiftright("moves", 4)),
    })


def switch_probs(forest: DataFrame, value: str = "weight") -> DataFrame:
    """rs, level, start, first, moves, target, p: next grid after a context (its own grid: the sum of its nine moves)."""
    kids = with_parent(forest.where("level > 1 and not (tail < 0 and moves = 0)"))
    target = F.when(F.col("tail") >= 0, F.col("tail")).otherwise(F.col("rs"))
    sums = kids.groupBy("rs", (F.col("level") - 1).alias("level"), F.col("p_start").alias("start"), F.col("p_first").alias("first"), F.col("p_moves").alias("moves"), target.alias("target")).agg(F.sum(value).alias("v"))
    w = W.partitionBy("rs", "level", "start", "first", "moves")
    return sums.withColumn("p", F.col("v") / F.sum("v").over(w)).drop("v")


def move_probs(forest: DataFrame, value: str = "weight", normalise: bool = True) -> DataFrame:
    """rs, level, start, first, moves, move, p: next cell on the same grid; normalised over the moves, or by the context's own count."""
    kids = with_parent(forest.where("tail < 0 and moves > 0"))
    sums = kids.select("rs", (F.col("level") - 1).alias("level"), F.col("p_start").alias("start"), F.col("p_first").alias("first"), F.col("p_moves").alias("moves"), (F.col("moves") % 16).cast("int").alias("move"), F.col(value).alias("v"))
    w = W.partitionBy("rs", "level", "start", "first", "moves")
    if normalise:
        return sums.withColumn("p", F.col("v") / F.sum("v").over(w)).drop("v")
    own = forest.where("tail < 0").select("rs", "level", "start", "first", "moves", F.col(value).alias("own"))
    return sums.join(own, ["rs", "level", "start", "first", "moves"]).withColumn("p", F.col("v") / F.col("own")).drop("v", "own")


def shape(hr: Hierarchy, rs: int, k: int) -> list[tuple[int, int]]:
    """(level, nodes) of the full tree of one grid."""
    n = hr.cells(rs) ** 2
    cells, led = [n], [2]
    out = [(0, 1), (1, n + 2)]
    for level in range(2, k + 1):
        switch = hr.m * (cells[-1] + (led[-1] if level > 2 else 0))
        cells.append(cells[-1] * 9)
        led.append(2 * n if level == 2 else led[-1] * 9)
        out.append((level, cells[-1] + led[-1] + switch))
    return out


def shape_table(spark: SparkSession, hr: Hierarchy, k: int) -> DataFrame:
    return spark.createDataFrame([(rs, level, nodes) for rs in hr.grids for level, nodes in shape(hr, rs, k)], "rs int, level int, nodes long")


def profile(forest: DataFrame) -> DataFrame:
    """Grouping sets: nodes and counts by (grid, level), by grid, by level, and in all."""
    return forest.cube("rs", "level").agg(F.count(F.lit(1)).alias("nodes"), F.sum("cnt").alias("cnt"))
