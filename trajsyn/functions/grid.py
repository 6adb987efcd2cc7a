"""Column expressions on nested square grids: cells, moves, the finest legal grid, parents and children."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

CELL = 1 << 20


@dataclass(frozen=True)
class Hierarchy:
    """`m` grids over a square world; grid 1 has cells of side v1, each next one of twice the side."""

    v1: int
    m: int
    world: int

    def side(self, rs: int) -> int:
        return self.v1 << (rs - 1)

    def cells(self, rs: int) -> int:
        """Cells along one axis."""
        return -(-self.world // self.side(rs))

    @property
    def grids(self) -> range:
        return range(1, self.m + 1)

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(rs, self.side(rs), self.cells(rs), self.cells(rs)) for rs in self.grids], "rs int, v long, nx int, ny int")

    @classmethod
    def from_speeds(cls, least: int, most: int, world: int) -> Hierarchy:
        """The full set: doubling sides from the least step on until the longest step is covered; no data is read."""
        m = 1
        while least << (m - 1) < most:
            m += 1
        return cls(least, m, world)


def validate(hr: Hierarchy, longest_step: int) -> bool:
    """Whether every step of at most `longest_step` along an axis is legal on the coarsest grid."""
    return longest_step < hr.side(hr.m)


def cell(x: Column | str, v: int | Column) -> Column:
    """Index of the half-open cell of side v that holds the coordinate: floor division, also for negative x."""
    c = F.col(x) if isinstance(x, str) else x
    v = F.lit(v) if isinstance(v, int) else v
    return ((c - F.pmod(c, v)) / v).cast("long")


def anchor(c: Column, v: int) -> Column:
    """Coordinate of a cell's middle."""
    return c * v + v // 2


def first_code(cx: Column, cy: Column) -> Column:
    """One number for a cell."""
    return (cx * CELL + cy).cast("long")


def move_code(cx1: Column, cy1: Column, cx2: Column, cy2: Column) -> Column:
    """1..9 for the nine neighbours (5: stay), row by row from south-west; null for all else."""
    dx, dy = cx2 - cx1, cy2 - cy1
    return F.when((F.abs(dx) <= 1) & (F.abs(dy) <= 1), (dy + 1) * 3 + dx + 2).cast("int")


def finest_grid(px: Column, py: Column, x: Column, y: Column, hr: Hierarchy, keep: tuple[int, ...] | None = None, metric: str = "chebyshev") -> Column:
    """Finest kept grid on which both ends of a step lie in the same or adjacent cells; null if there is none."""
    out = None
    for rs in keep or hr.grids:
        v = hr.side(rs)
        dx, dy = F.abs(cell(x, v) - cell(px, v)), F.abs(cell(y, v) - cell(py, v))
        legal = (dx <= 1) & (dy <= 1) if metric == "chebyshev" else dx * dx + dy * dy <= 1
        out = F.when(legal, rs) if out is None else out.when(legal, rs)
    return out


def stay_grid(points: list[tuple[Column, Column]], hr: Hierarchy) -> Column:
    """Finest grid on which all points share a cell (nested grids: on all coarser ones, too); m + 1 if none."""
    if len(points) <= 1:
        return F.lit(0)
    out = None
    for rs in hr.grids:
        v = hr.side(rs)
        same = F.lit(True)
        for x, y in points[1:]:
            same = same & (cell(x, v) == cell(points[0][0], v)) & (cell(y, v) == cell(points[0][1], v))
        out = F.when(same, rs) if out is None else out.when(same, rs)
    return out.otherwise(hr.m + 1)


def parent(c: Column, rs: int, to: int) -> Column:
    """Index of the cell of coarser grid `to` over a cell of grid rs."""
    return F.shiftright(c, to - rs)


def children(cx: str, cy: str, rs: int, to: int) -> Column:
    """Array of the (cx, cy) of grid `to` < rs inside a cell of grid rs."""
    n = 1 << (rs - to)
    return F.expr(f"flatten(transform(sequence(0, {n - 1}), i -> transform(sequence(0, {n - 1}), j -> struct({cx} * {n} + i AS cx, {cy} * {n} + j AS cy))))")


def nearest(points: DataFrame, anchors: DataFrame, key: str, most_anchors: int = 10_000) -> DataFrame:
    """key, anchor: nearest of any set of anchors (ties: smaller anchor id).

    Up to `most_anchors` (counted first) they are one broadcast array that every point scans; more are
    refused here: lay them out by cells of a grid and use nearest_by_cells.
    """
    n = anchors.limit(most_anchors + 1).count()
    if n > most_anchors:
        raise ValueError("too many anchors to broadcast; use nearest_by_cells")
    packed = F.broadcast(anchors.agg(F.array_sort(F.collect_list(F.struct("anchor", "ax", "ay"))).alias("all")))
    best = F.array_min(F.transform("all", lambda a: F.struct(((F.col("x") - a["ax"]) * (F.col("x") - a["ax"]) + (F.col("y") - a["ay"]) * (F.col("y") - a["ay"])).alias("d"), a["anchor"].alias("anchor"))))
    return points.join(packed).select(key, best["anchor"].alias("anchor"))


def nearest_by_cells(points: DataFrame, anchors: DataFrame, key: str, side: float) -> DataFrame:
    """As nearest, for many anchors: equi-join of points with anchors in the 3 x 3 cells around them.

    Exact wherever a point has an anchor within `side`; points without any in reach get a null anchor.
    """
    at = lambda c: F.floor(F.col(c) / side).cast("long")
    ring = F.expr("flatten(transform(sequence(-1, 1), i -> transform(sequence(-1, 1), j -> struct(gx + i AS gx, gy + j AS gy))))")
    p = points.select(key, "x", "y", at("x").alias("gx"), at("y").alias("gy")).select(key, "x", "y", F.explode(ring).alias("g")).select(key, "x", "y", "g.gx", "g.gy")
    a = anchors.select("anchor", "ax", "ay", at("ax").alias("gx"), at("ay").alias("gy"))
    d = (F.col("x") - F.col("ax")) ** 2 + (F.col("y") - F.col("ay")) ** 2
    near = p.join(a, ["gx", "gy"]).groupBy(key).agg(F.min(F.struct(d.alias("d"), "anchor")).alias("b")).select(key, F.col("b.anchor").alias("anchor"))
    return points.select(key).join(near, key, "left")


def desiderata(anchors: DataFrame, members: DataFrame) -> DataFrame:
    """Checks of a set of reference systems: per system the most neighbours, the most children, and the mean gap.

    anchors(rs, anchor, ax, ay, parent) with a radius column `reach` for neighbourhood; members: (rs, anchor, other) neighbour pairs.
    """
    n = members.groupBy("rs", "anchor").count().groupBy("rs").agg(F.max("count").alias("most_neighbours"))
    c = anchors.where("parent is not null").groupBy((F.col("rs") + 1).alias("rs"), "parent").count().groupBy("rs").agg(F.max("count").alias("most_children"))
    b = anchors.select("rs", F.col("anchor").alias("other"), F.col("ax").alias("bx"), F.col("ay").alias("by"))
    gap = members.join(anchors.select("rs", "anchor", "ax", "ay"), ["rs", "anchor"]).join(b, ["rs", "other"]).groupBy("rs").agg(F.avg(F.hypot(F.col("ax") - F.col("bx"), F.col("ay") - F.col("by"))).alias("mean_gap"))
    w = W.orderBy("rs")
    return n.join(c, "rs", "left").join(gap, "rs").withColumn("growth", F.col("mean_gap") / F.lag("mean_gap").over(w))
