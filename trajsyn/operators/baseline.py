"""The uniform-grid baseline: noisy grams over one grid, then sequences rebuilt from overlapping grams.

The reconstruction phase is known by description only; the counts of joined sequences assume that what follows a
shared middle does not depend on what came before it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.grid import Hierarchy
from ..functions.privacy import laplace, level_budget
from .markov import START, STOP, cell_symbols, prefix_tree

MOST_NODES = 3_000_000


def symbols(traj: DataFrame, hr: Hierarchy, rs: int, l_max: int) -> DataFrame:
    """uid, tid, pos, sym with start and stop symbols around the first l_max points."""
    df = cell_symbols(traj, hr.side(rs), l_max)
    ends = df.groupBy("uid", "tid").agg(F.max("pos").alias("n"))
    heads = ends.select("uid", "tid", F.lit(0).alias("pos"), F.lit(START).alias("sym"))
    tails = ends.select("uid", "tid", (F.col("n") + 1).alias("pos"), F.lit(STOP).alias("sym"))
    return df.unionByName(heads).unionByName(tails)


def domain(hr: Hierarchy, rs: int) -> list[str]:
    n = hr.cells(rs)
    return [STOP, *(f"{x}_{y}" for x in range(n) for y in range(n))]


def sanitise(traj: DataFrame, hr: Hierarchy, rs: int, l_max: int = 20, k: int = 4, eps: float = 1.0, seed: str | int | None = 0, cap: int = MOST_NODES, cut=None) -> DataFrame | None:
    """level, gram, cnt (noisy) of released grams; None if the candidates of some level would be more than `cap`.

    Any cell may follow any other, so a survivor has a child for each cell.  A trip's first l_max points bound its
    change of a level by l_max + 2; with trips as units the noise is Laplace((l_max + 2) / eps_level).  A gram goes
    on if its noisy count is over the noise's standard deviation.
    """
    spark = traj.sparkSession
    truth = prefix_tree(symbols(traj, hr, rs, l_max), k)
    budget = level_budget(eps, k)
    cells = spark.createDataFrame([(c,) for c in domain(hr, rs)], "sym string")
    out, alive, n_alive = None, None, 1
    for level in range(1, k + 1):
        if n_alive * (hr.cells(rs) ** 2 + 1) > cap:
            return None
        scale = (l_max + 2) / budget[level]
        if level == 1:
            cand = cells.where(F.col("sym") != STOP).select(F.col("sym").alias("gram")).union(spark.createDataFrame([(START,)], "gram string"))
        else:
            cand = alive.crossJoin(F.broadcast(cells)).select(F.concat_ws(" ", "gram", "sym").alias("gram"))
        got = cand.join(truth.where(F.col("level") == level).select("gram", F.col("cnt").alias("true")), "gram", "left")
        got = got.select(F.lit(level).alias("level"), "gram", (F.coalesce("true", F.lit(0)) + laplace(["gram", F.lit(level)], scale, seed)).alias("cnt"))
        got = got.where(F.col("cnt") >= scale * 2**0.5)
        if cut is not None:
            got = cut(got, level)
        alive = got.where(~F.col("gram").endswith(STOP)).select("gram")
        n_alive = alive.count()
        out = got if out is None else out.unionByName(got)
    return out


def join_once(left: DataFrame, tree: DataFrame, width: int) -> DataFrame:
    """gram, cnt one symbol longer: grams whose last `width` - 1 symbols begin a released gram of `width`; the count is
    c(left) c(right) / c(overlap)."""
    parts = F.split("gram", " ")
    over = F.concat_ws(" ", F.slice(parts, -(width - 1), width - 1))
    a = left.select("gram", F.col("cnt").alias("a"), over.alias("mid"))
    right = tree.where(F.col("level") == width).select(F.concat_ws(" ", F.slice(parts, 1, width - 1)).alias("mid"), F.element_at(parts, -1).alias("last"), F.col("cnt").alias("b"))
    mid = tree.where(F.col("level") == width - 1).select(F.col("gram").alias("mid"), F.col("cnt").alias("m"))
    joined = a.join(right, "mid").join(mid, "mid")
    return joined.select(F.concat_ws(" ", "gram", "last").alias("gram"), (F.col("a") * F.col("b") / F.greatest(F.col("m"), F.lit(1.0))).alias("cnt"))


def reconstruct(tree: DataFrame, l_max: int, width: int, least: float = 0.5, cut=None) -> DataFrame:
    """gram, cnt: whole sequences from START to STOP, grown a symbol a round; those under `least` are given up."""
    live = tree.where((F.col("level") == width) & F.col("gram").startswith(START)).select("gram", "cnt")
    done = live.where(F.col("gram").endswith(STOP))
    short = tree.where((F.col("level") < width) & F.col("gram").startswith(START) & F.col("gram").endswith(STOP)).select("gram", "cnt")
    out = done.unionByName(short)
    live = live.where(~F.col("gram").endswith(STOP))
    for r in range(width + 1, l_max + 3):
        live = join_once(live, tree, width).where(F.col("cnt") >= least)
        if cut is not None:
            live = cut(live, r)
        if live.isEmpty():
            break
        out = out.unionByName(live.where(F.col("gram").endswith(STOP)))
        live = live.where(~F.col("gram").endswith(STOP))
    return out


def expand(rebuilt: DataFrame, hr: Hierarchy, rs: int) -> DataFrame:
    """uid, tid, pos, x, y: round(cnt) trips of each rebuilt sequence, at the middles of its cells."""
    v = hr.side(rs)
    df = rebuilt.withColumn("n", F.round("cnt").cast("int")).where("n > 0")
    df = df.select("gram", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("copy"))
    df = df.select(F.xxhash64("gram", "copy").alias("uid"), F.posexplode(F.split("gram", " ")).alias("i", "s")).where(~F.col("s").isin(START, STOP))
    xy = F.split("s", "_")
    return df.select("uid", F.lit(0).cast("long").alias("tid"), F.col("i").cast("int").alias("pos"), (xy[0].cast("long") * v + v // 2).alias("x"), (xy[1].cast("long") * v + v // 2).alias("y"))
