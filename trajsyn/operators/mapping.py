"""From trajectories to tokens on nested grids: grid of each step, segments, grams."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.grid import Hierarchy, cell, finest_grid, first_code, move_code, stay_grid

TRIP = ["uid", "tid", "part"]


def steps(traj: DataFrame, hr: Hierarchy, keep: tuple[int, ...] | None = None, hysteresis: int = 3, downshift: str = "printed", metric: str = "chebyshev") -> DataFrame:
    """uid, tid, part, pos, x, y, fine, stay: for the step that ends at each point the finest legal grid, and the
    finest grid on which the last `hysteresis` points share a cell.

    A step that is legal on no kept grid cuts the trip: the next point opens a new part.  With downshift
    'after_third' the shared cell is asked of the points before the step's end.  Before the first point
    stands a copy of it.
    """
    w = W.partitionBy("uid", "tid").orderBy("pos")
    late = 1 if downshift == "after_third" else 0
    lags = {f"__x{i}": F.coalesce(F.lag("x", i).over(w), F.first("x").over(w)) for i in range(1, hysteresis + late)}
    lags |= {f"__y{i}": F.coalesce(F.lag("y", i).over(w), F.first("y").over(w)) for i in range(1, hysteresis + late)}
    lags |= {"__px": F.lag("x").over(w), "__py": F.lag("y").over(w)}
    df = traj.select("uid", "tid", "pos", "x", "y").withColumns(lags)
    at = [(F.col("x"), F.col("y")) if i == 0 else (F.col(f"__x{i}"), F.col(f"__y{i}")) for i in range(hysteresis + late)][late:]
    fine = finest_grid(F.col("__px"), F.col("__py"), F.col("x"), F.col("y"), hr, keep, metric)
    df = df.select("uid", "tid", "pos", "x", "y", F.col("__px").isNull().alias("head"), fine.alias("fine"), stay_grid(at, hr).alias("stay"))
    cut = (~F.col("head") & F.col("fine").isNull()).cast("int")
    df = df.withColumn("part", F.sum(cut).over(w.rowsBetween(W.unboundedPreceding, 0)).cast("int"))
    return df.select("uid", "tid", "part", "pos", "x", "y", F.when(F.col("head"), None).otherwise(F.col("fine")).alias("fine"), "stay")


def _fold(df: DataFrame, finest: int) -> DataFrame:
    """The grid of each step by a fold over the packed trip; all in the JVM."""
    pts = F.array_sort(F.collect_list(F.struct("pos", "x", "y", "fine", "stay")))
    packed = df.groupBy(*TRIP).agg(pts.alias("pts"))
    zero = F.struct(F.lit(finest).alias("g"), F.array().cast("array<int>").alias("out"))

    def step(acc, p):
        g = F.when(p["fine"].isNull(), acc["g"]).when((p["fine"] >= acc["g"]) | (acc["g"] >= p["stay"]), p["fine"]).otherwise(acc["g"])
        return F.struct(g.alias("g"), F.concat(acc["out"], F.array(g)).alias("out"))

    packed = packed.withColumn("gs", F.aggregate("pts", zero, step, lambda a: a["out"]))
    rows = packed.select(*TRIP, F.explode(F.arrays_zip("pts", "gs")).alias("r"))
    return rows.select(*TRIP, "r.pts.pos", "r.pts.x", "r.pts.y", F.col("r.gs").alias("g"))


def _kernel(finest: int):
    """The same fold for sorted batches of whole trips, one position of all trips at a time."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values([*TRIP, "pos"], kind="stable")
        new = (pdf[TRIP].ne(pdf[TRIP].shift())).any(axis=1).to_numpy()
        first = np.flatnonzero(new)
        lens = np.diff(first, append=len(pdf))
        fine, stay = pdf.fine.fillna(0).to_numpy(np.int64), pdf.stay.to_numpy(np.int64)
        order = np.argsort(-lens, kind="stable")
        first, lens = first[order], lens[order]
        g, out = np.full(len(first), finest), np.zeros(len(pdf), np.int32)
        for t in range(int(lens.max(initial=0))):
            live = int(np.searchsorted(-lens, -t, "left"))
            at = first[:live] + t
            f = fine[at]
            g[:live] = np.where((f > 0) & ((f >= g[:live]) | (g[:live] >= stay[at])), f, g[:live])
            out[at] = g[:live]
        return pdf.assign(g=out)[[*TRIP, "pos", "x", "y", "g"]]

    return run


def map_trajectories(traj: DataFrame, hr: Hierarchy, keep: tuple[int, ...] | None = None, hysteresis: int = 3, downshift: str = "printed", metric: str = "chebyshev", engine: str = "fold") -> DataFrame:
    """uid, tid, part, pos, x, y, g: the grid of the step that ends at each point.

    A step moves to a coarser grid at once, to a finer one only where the last `hysteresis` points share a
    cell of the current grid (1: always, the greedy variant).  The test needs two small numbers for a step, so
    the state is one grid index.  engine 'fold' packs a trip into an array in the JVM; 'kernel' runs the same
    recurrence in numpy over groups of trips, for trips of many thousands of points.
    """
    keep = tuple(sorted(keep)) if keep else tuple(hr.grids)
    df = steps(traj, hr, keep, hysteresis, downshift, metric)
    if engine == "fold":
        return _fold(df, keep[0])
    return df.groupBy("uid").applyInPandas(_kernel(keep[0]), "uid long, tid long, part int, pos int, x long, y long, g int")


def segments(mapped: DataFrame, hr: Hierarchy, emit: str = "hinge") -> DataFrame:
    """Tokens: uid, tid, part, seg, rs, i, cx, cy, start (1: trip, 2: segment), tail (next segment's grid; 0: stop).

    A segment is a run of steps on one grid.  With 'hinge' it holds both ends of its steps, so the point where
    the grid changes is written on both grids; with 'single' a point is written once, on the grid of the step it opens.
    """
    w = W.partitionBy(*TRIP).orderBy("pos")
    df = mapped.withColumns({"__first": F.row_number().over(w) == 1, "__next": F.lead("g").over(w)})
    df = df.withColumn("g", F.when(F.col("__first") & F.col("__next").isNotNull(), F.col("__next")).otherwise(F.col("g")))
    df = df.withColumn("__turn", F.coalesce(F.col("g") != F.lag("g").over(w), F.lit(False)).cast("int"))
    df = df.withColumn("seg", (1 + F.sum("__turn").over(w.rowsBetween(W.unboundedPreceding, 0))).cast("int"))
    turns = F.col("__next").isNotNull() & (F.col("__next") != F.col("g"))
    here = F.struct(F.col("seg").alias("seg"), F.col("g").alias("rs"), F.when(turns, F.col("__next")).when(F.col("__next").isNull(), 0).alias("tail"))
    there = F.struct((F.col("seg") + 1).alias("seg"), F.col("__next").alias("rs"), F.lit(None).cast("int").alias("tail"))
    both = F.when(turns, F.array(here, there) if emit == "hinge" else F.array(there)).otherwise(F.array(here))
    rows = df.select(*TRIP, "pos", "x", "y", F.explode(both).alias("s")).select(*TRIP, "pos", "x", "y", "s.*")
    side = F.element_at(F.lit([hr.side(r) for r in hr.grids]), F.col("rs"))
    ws = W.partitionBy(*TRIP, "seg").orderBy("pos")
    whole = W.partitionBy(*TRIP, "seg")
    if emit == "single":
        last = W.partitionBy(*TRIP).orderBy("seg")
        heads = rows.select(*TRIP, "seg", "rs").distinct().withColumn("tail2", F.coalesce(F.lead("rs").over(last), F.lit(0)))
        rows = rows.drop("tail").join(heads.drop("rs"), [*TRIP, "seg"]).withColumnRenamed("tail2", "tail")
    return rows.select(
        *TRIP, "seg", "rs",
        F.row_number().over(ws).alias("i"),
        cell("x", side).alias("cx"), cell("y", side).alias("cy"),
        F.when(F.col("seg") > 1, 2).otherwise(1).alias("start"),
        F.max("tail").over(whole).alias("tail"),
    )


def grams(tokens: DataFrame, k: int, places: bool = False) -> DataFrame:
    """uid, rs, level, start, first, moves, tail (places: also tid, part, seg, i of the first cell): every gram of at most k symbols of every segment.

    A segment's symbols are its start, its cells and its tail; a gram opens at the start or at a cell, and may
    end with the tail.  The first cell is one number, each further cell a hexadecimal digit of `moves`; -1 stands
    for no cell or no tail.
    """
    seg = [*TRIP, "seg"]
    w = W.partitionBy(*seg).orderBy("i")
    df = tokens.withColumn("__m", move_code(F.col("cx"), F.col("cy"), F.lead("cx").over(w), F.lead("cy").over(w)))
    df = df.withColumn("__left", F.count(F.lit(1)).over(W.partitionBy(*seg)) - F.col("i") + 1)
    for c in range(2, k):
        df = df.withColumn(f"__l{c}", F.lead("__m", c - 1).over(w))
    moves, runs = [F.lit(0).cast("long")], []
    for c in range(2, k + 1):
        moves.append(moves[-1] * 16 + (F.col("__m") if c == 2 else F.col(f"__l{c - 1}")))
    first, none = first_code(F.col("cx"), F.col("cy")), F.lit(-1)
    opens = F.col("i") == 1

    def gram(when, level, start, key, mv, tail):
        return F.when(when, F.struct(F.lit(level).alias("level"), start.cast("int").alias("start"), key.cast("long").alias("first"), mv.cast("long").alias("moves"), tail.cast("int").alias("tail")))

    zero = F.lit(0)
    runs.append(gram(opens, 1, F.col("start"), none, zero, none))
    for c in range(1, k + 1):
        there, ends = F.col("__left") >= c, F.col("__left") == c
        runs.append(gram(there, c, zero, first, moves[c - 1], none))
        if c + 1 <= k:
            runs.append(gram(ends, c + 1, zero, first, moves[c - 1], F.col("tail")))
            runs.append(gram(there & opens, c + 1, F.col("start"), first, moves[c - 1], none))
        if c + 2 <= k:
            runs.append(gram(ends & opens, c + 2, F.col("start"), first, moves[c - 1], F.col("tail")))
    kept = ["uid", *TRIP[1:], "seg", "i", "rs"] if places else ["uid", "rs"]
    return df.select(*kept, F.explode(F.filter(F.array(*runs), lambda g: g.isNotNull())).alias("n")).select(*kept, "n.*")
