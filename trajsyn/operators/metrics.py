"""Utility measures: diameters, trips, patterns, divergences, and counts about models."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.grid import CELL, Hierarchy, cell, finest_grid

TRIP = ["uid", "tid"]


def dataset_summary(traj: DataFrame, hr: Hierarchy) -> DataFrame:
    """individuals, trips, points, longest, mean length, and occupied cells of grid 1."""
    trips = traj.groupBy(*TRIP).agg(F.count(F.lit(1)).alias("n"))
    a = trips.agg(F.count_distinct("uid").alias("individuals"), F.count(F.lit(1)).alias("trips"), F.sum("n").alias("points"), F.max("n").alias("longest"), F.avg("n").alias("mean_length"))
    b = traj.agg(F.count_distinct(cell("x", hr.v1), cell("y", hr.v1)).alias("cells"))
    return a.join(b)


def step_profile(traj: DataFrame, hr: Hierarchy) -> DataFrame:
    """rs, steps: steps by their finest legal grid."""
    w = W.partitionBy(*TRIP).orderBy("pos")
    df = traj.withColumns({"px": F.lag("x").over(w), "py": F.lag("y").over(w)}).where("px is not null")
    return df.select(finest_grid(F.col("px"), F.col("py"), F.col("x"), F.col("y"), hr).alias("rs")).groupBy("rs").agg(F.count(F.lit(1)).alias("steps"))


def diameter(traj: DataFrame) -> DataFrame:
    """uid, tid, d2, d: largest distance between two points of a trip.

    The two farthest points are corners of the hull, and a point that is extreme in none of 2 * 8 directions
    can still be one, so all pairs of distinct points are compared, inside the packed trip, in the JVM.
    """
    packed = traj.groupBy(*TRIP).agg(F.collect_set(F.struct("x", "y")).alias("p"))
    sq = lambda a, b: (a["x"] - b["x"]) * (a["x"] - b["x"]) + (a["y"] - b["y"]) * (a["y"] - b["y"])
    far = F.aggregate("p", F.lit(0).cast("long"), lambda m, a: F.greatest(m, F.aggregate("p", F.lit(0).cast("long"), lambda s, b: F.greatest(s, sq(a, b)))))
    return packed.select(*TRIP, far.alias("d2")).withColumn("d", F.sqrt(F.col("d2").cast("double")))


def diameter_by_hull(traj: DataFrame) -> DataFrame:
    """The same for very long trips: hull corners first (numpy, Arrow batches by individual)."""
    import numpy as np
    import pandas as pd

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = []
        for (u, t), g in pdf.groupby(TRIP):
            pts = np.unique(g[["x", "y"]].to_numpy(np.int64), axis=0)
            half = []
            for seq in (pts, pts[::-1]):
                h: list = []
                for p in seq.tolist():
                    while len(h) > 1 and (h[-1][0] - h[-2][0]) * (p[1] - h[-2][1]) - (h[-1][1] - h[-2][1]) * (p[0] - h[-2][0]) <= 0:
                        h.pop()
                    h.append(p)
                half += h
            c = np.array(half, np.int64)
            rows.append((u, t, max(int(((c - q) ** 2).sum(axis=1).max()) for q in c)))
        return pd.DataFrame(rows, columns=["uid", "tid", "d2"])

    return traj.select(*TRIP, "x", "y").groupBy("uid").applyInPandas(run, "uid long, tid long, d2 long").withColumn("d", F.sqrt(F.col("d2").cast("double")))


def diameter_hist(diam: DataFrame, width: float, buckets: int = 25) -> DataFrame:
    """bucket, p: trips by buckets of equal width, the last one open to the right; empty buckets have p = 0."""
    b = F.least(F.floor(F.col("d") / width), F.lit(buckets - 1)).cast("int")
    counts = diam.groupBy(b.alias("bucket")).agg(F.count(F.lit(1)).alias("n"))
    every = diam.sparkSession.range(buckets).select(F.col("id").cast("int").alias("bucket"))
    total = F.sum("n").over(W.partitionBy(F.lit(1)))
    return every.join(F.broadcast(counts), "bucket", "left").select("bucket", F.coalesce(F.col("n") / total, F.lit(0.0)).alias("p"))


def _kl_part(p: Column, m: Column) -> Column:
    return F.when(p > 0, p * F.ln(p / m)).otherwise(0.0)


def jsd(p: DataFrame, q: DataFrame, key: list[str], by: list[str] | None = None) -> DataFrame:
    """jsd (natural logarithm, at most ln 2) of two tables (key, p), in all or for each group of columns `by`."""
    by = by or []
    a, b = p.select(*by, *key, F.col("p").alias("a")), q.select(*by, *key, F.col("p").alias("b"))
    both = a.join(b, [*by, *key], "full_outer").na.fill(0.0, ["a", "b"])
    m = (F.col("a") + F.col("b")) / 2
    part = (_kl_part(F.col("a"), m) + _kl_part(F.col("b"), m)) / 2
    return both.groupBy(*by).agg(F.sum(part).alias("jsd"))


def e_diameter(syn: DataFrame, raw: DataFrame, width: float) -> DataFrame:
    return jsd(diameter_hist(diameter(syn), width), diameter_hist(diameter(raw), width), ["bucket"])


def trip_ends(traj: DataFrame, v: int) -> DataFrame:
    """sx, sy, ex, ey: cells of side v of the first and last point of each trip."""
    ends = traj.groupBy(*TRIP).agg(F.min_by(F.struct("x", "y"), "pos").alias("s"), F.max_by(F.struct("x", "y"), "pos").alias("e"))
    return ends.select(cell(F.col("s.x"), v).alias("sx"), cell(F.col("s.y"), v).alias("sy"), cell(F.col("e.x"), v).alias("ex"), cell(F.col("e.y"), v).alias("ey"))


def start_regions(traj: DataFrame, v: int, most: int | None = 1000, seed: int = 0) -> DataFrame:
    """rx, ry: middles of 3 x 3 regions in which trips start; at most `most`, by hash order (a stated draw)."""
    return regions_of(trip_ends(traj, v), most, seed)


def regions_of(ends: DataFrame, most: int | None, seed: int) -> DataFrame:
    s = ends.select(F.col("sx").alias("rx"), F.col("sy").alias("ry")).distinct()
    return s if most is None else s.orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), "rx", "ry").cast("binary"))).limit(most)


def trip_dist(traj: DataFrame, v: int, regions: DataFrame) -> DataFrame:
    """rx, ry, ex, ey, p: end cells of the trips that start in each region."""
    return dist_of(trip_ends(traj, v).withColumn("n", F.lit(1).cast("long")), regions)


def dist_of(ends: DataFrame, regions: DataFrame, by: list[str] | None = None) -> DataFrame:
    """The same of n trips for each sx, sy, ex, ey, in all or for each group of columns `by`."""
    by = by or []
    ring = F.expr("flatten(transform(sequence(-1, 1), i -> transform(sequence(-1, 1), j -> struct(sx + i AS rx, sy + j AS ry))))")
    near = ends.select(*by, "ex", "ey", "n", F.explode(ring).alias("r")).select(*by, "r.rx", "r.ry", "ex", "ey", "n")
    n = near.join(regions, ["rx", "ry"]).groupBy(*by, "rx", "ry", "ex", "ey").agg(F.sum("n").alias("n"))
    return n.select(*by, "rx", "ry", "ex", "ey", (F.col("n") / F.sum("n").over(W.partitionBy(*by, "rx", "ry"))).alias("p"))


def e_trip(syn: DataFrame, raw: DataFrame, v: int, regions: DataFrame) -> DataFrame:
    return trip_divergence(trip_dist(syn, v, regions), trip_dist(raw, v, regions), regions)


def trip_divergence(a: DataFrame, b: DataFrame, regions: DataFrame, by: list[str] | None = None) -> DataFrame:
    """e_trip: mean divergence of two trip_dist over the regions; a region without trips on one side counts ln 2, on both 0.
    In all, or for each group of columns `by`, which all three tables have."""
    by = by or []
    at = [*by, "rx", "ry"]
    each = jsd(a, b, ["ex", "ey"], at)
    sides = a.select(*at, F.lit(1).alias("a")).distinct().join(b.select(*at, F.lit(1).alias("b")).distinct(), at, "full_outer")
    value = F.when(F.col("a").isNull() | F.col("b").isNull(), F.ln(F.lit(2.0))).otherwise(F.coalesce("jsd", F.lit(0.0)))
    per = sides.join(each, at, "left").select(*at, value.alias("j"))
    return regions.join(per, at, "left").groupBy(*by).agg(F.avg(F.coalesce("j", F.lit(0.0))).alias("e_trip"))


def crossed_cells(traj: DataFrame, v: int) -> DataFrame:
    """uid, tid, i, cx, cy: cells of side v that the straight lines between consecutive points pass, without repeats in a row.

    A step's crossings of grid lines are exact fractions of it; between two crossings it lies in one cell, that of
    the middle.  The order key is the step and the fraction (as a double of integers under 2^53).
    """
    w = W.partitionBy(*TRIP).orderBy("pos")
    df = traj.select(*TRIP, "pos", "x", "y", F.lead("x").over(w).alias("x2"), F.lead("y").over(w).alias("y2"))
    df = df.withColumns({"x2": F.coalesce("x2", "x"), "y2": F.coalesce("y2", "y")})

    def cuts(a: str, b: str) -> Column:
        lo, hi = F.least(cell(a, v), cell(b, v)), F.greatest(cell(a, v), cell(b, v))
        lines = F.when(hi > lo, F.sequence(lo + 1, hi)).otherwise(F.array().cast("array<bigint>"))
        # both differences have one sign, so absolute values: a step that leaves a line to the west or south is cut at 0, not at -0.0
        return F.transform(lines, lambda g: F.abs(g * v - F.col(a)).cast("double") / F.abs(F.col(b) - F.col(a)).cast("double"))

    t = F.array_sort(F.array_distinct(F.concat(F.array(F.lit(0.0), F.lit(1.0)), cuts("x", "x2"), cuts("y", "y2"))))
    df = df.withColumn("t", t)
    n = F.size("t")
    mids = F.transform(F.sequence(F.lit(1), n - 1), lambda i: (F.get("t", i - 1) + F.get("t", i)) / 2)
    at = F.transform(mids, lambda m: F.struct(m.alias("m"), F.floor((F.col("x") + m * (F.col("x2") - F.col("x"))) / v).alias("cx"), F.floor((F.col("y") + m * (F.col("y2") - F.col("y"))) / v).alias("cy")))
    rows = df.select(*TRIP, "pos", F.explode(at).alias("c")).select(*TRIP, "pos", "c.m", "c.cx", "c.cy")
    o = W.partitionBy(*TRIP).orderBy("pos", "m")
    same = (F.lag("cx").over(o) == F.col("cx")) & (F.lag("cy").over(o) == F.col("cy"))
    rows = rows.withColumn("same", F.coalesce(same, F.lit(False))).where("not same")
    return rows.select(*TRIP, F.row_number().over(o).alias("i"), "cx", "cy")


def top_patterns(cells: DataFrame, p: int, ks: tuple[int, ...] = (2, 3, 4, 5, 6)) -> DataFrame:
    """pattern, cnt: the p most frequent cell sequences of the lengths ks, pooled; ties by pattern."""
    o = W.partitionBy(*TRIP).orderBy("i")
    df = cells.withColumn("c", F.concat_ws("_", "cx", "cy"))
    leads = {f"c{j}": F.lead("c", j).over(o) for j in range(1, max(ks))}
    df = df.withColumns(leads)
    grams = F.array(*[F.when(F.col(f"c{n - 1}").isNotNull(), F.concat_ws(" ", "c", *[f"c{j}" for j in range(1, n)])) for n in ks])
    counted = df.select(F.explode(F.filter(grams, lambda g: g.isNotNull())).alias("pattern")).groupBy("pattern").agg(F.count(F.lit(1)).alias("cnt"))
    return counted.orderBy(F.desc("cnt"), "pattern").limit(p)


def f1(a: DataFrame, b: DataFrame) -> DataFrame:
    """precision, recall, f1 of pattern set a against b; 0 where both are empty."""
    hit = a.select("pattern").join(b.select("pattern"), "pattern", "left_semi").agg(F.count(F.lit(1)).alias("hit"))
    na, nb = a.agg(F.count(F.lit(1)).alias("na")), b.agg(F.count(F.lit(1)).alias("nb"))
    df = hit.join(na).join(nb)
    share = lambda x, y: F.when(F.col(y) > 0, F.col(x) / F.col(y)).otherwise(0.0)
    return df.select(share("hit", "na").alias("precision"), share("hit", "nb").alias("recall"), F.when(F.col("na") + F.col("nb") > 0, 2 * F.col("hit") / (F.col("na") + F.col("nb"))).otherwise(0.0).alias("f1"))


def segment_stats(tokens: DataFrame) -> DataFrame:
    """rs, segments, mean_length, longest of segments by grid."""
    per = tokens.groupBy("uid", "tid", "part", "seg", "rs").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("rs").agg(F.count(F.lit(1)).alias("segments"), F.avg("n").alias("mean_length"), F.max("n").alias("longest"))


def turns(traj: DataFrame, v: int) -> DataFrame:
    """moves, sharp: pairs of consecutive changes of cell, and those that turn by more than a right angle."""
    w = W.partitionBy(*TRIP).orderBy("pos")
    c = traj.withColumns({"cx": cell("x", v), "cy": cell("y", v)})
    c = c.withColumns({"dx": F.col("cx") - F.lag("cx").over(w), "dy": F.col("cy") - F.lag("cy").over(w)}).where("dx <> 0 or dy <> 0")
    c = c.withColumn("dot", F.col("dx") * F.lag("dx").over(w) + F.col("dy") * F.lag("dy").over(w)).where("dot is not null")
    return c.agg(F.count(F.lit(1)).alias("moves"), F.count_if(F.col("dot") < 0).alias("sharp"))


def max_length(traj: DataFrame) -> DataFrame:
    return traj.groupBy(*TRIP).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("max_length"))


def domain_sizes(hr: Hierarchy, k: int) -> list[tuple[int, int, float, float]]:
    """(rs, cells, nodes of a plain tree, nodes with the nine-neighbour restriction) of trees of height k."""
    return [(rs, hr.cells(rs) ** 2, float(hr.cells(rs) ** 2) ** (k + 1), float(9**k) * hr.cells(rs) ** 2) for rs in hr.grids]


def trip_rollup(traj: DataFrame, dim: DataFrame) -> DataFrame:
    """region, nation, trips, points: rolled up over the individuals' places."""
    per = traj.groupBy(*TRIP).agg(F.count(F.lit(1)).alias("n")).join(dim, "uid")
    return per.rollup("region", "nation").agg(F.count(F.lit(1)).alias("trips"), F.sum("n").alias("points"))


def cells_cube(traj: DataFrame, hr: Hierarchy, rs: int) -> DataFrame:
    """cx, cy, points, users: visits by cell, by row, by column and in all."""
    v = hr.side(rs)
    return traj.select("uid", cell("x", v).alias("cx"), cell("y", v).alias("cy")).cube("cx", "cy").agg(F.count(F.lit(1)).alias("points"), F.count_distinct("uid").alias("users"))


def pattern_key(first: Column) -> Column:
    """cx_cy of a first-cell number."""
    return F.concat_ws("_", F.floor(first / CELL), first % CELL)
