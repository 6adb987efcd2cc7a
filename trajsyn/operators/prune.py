"""Noisy forests: noise on every candidate node, zero counts included, and pruning level by level."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.grid import CELL, Hierarchy
from ..functions.privacy import laplace, level_budget, theta_rows
from .forest import KEY, with_parent

NODE = [*KEY, "lx", "ly"]
BLOCK = 4096


def _roots(spark: SparkSession, keep: tuple[int, ...]) -> DataFrame:
    return spark.createDataFrame([(rs, 0, 0, -1, 0, -1, -1, -1) for rs in keep], "rs int, level int, start int, first long, moves long, tail int, lx int, ly int")


def candidates(parents: DataFrame, hr: Hierarchy, keep: tuple[int, ...], level: int, carry: tuple[str, ...] = ()) -> DataFrame:
    """All children on `level` of surviving nodes, from the shape of the tree alone (no data): NODE, and the parents' columns `carry`.

    A node above all cells of a grid is dealt out in blocks of `BLOCK` cells, so no row and no task holds the grid.
    """
    side = {rs: hr.cells(rs) for rs in keep}
    n = F.element_at(F.lit([side.get(r, 0) for r in hr.grids]), F.col("rs")).cast("long")
    root, lone = F.col("level") == 0, F.col("lx") < 0
    blocks = F.when(root | lone, F.sequence(F.lit(0).cast("long"), n * n - 1, F.lit(BLOCK).cast("long"))).otherwise(F.array(F.lit(0).cast("long")))
    parents = parents.withColumn("block", F.explode(blocks))
    if level <= 2:
        parents = parents.repartition(*carry, "rs", "start", "first", "block")
    child = lambda start, first, moves, tail, lx, ly: F.struct(start.cast("int").alias("start"), first.cast("long").alias("first"), moves.cast("long").alias("moves"), tail.cast("int").alias("tail"), lx.cast("int").alias("lx"), ly.cast("int").alias("ly"))
    no = F.lit(-1)
    anywhere = F.transform(F.sequence(F.col("block"), F.least(F.col("block") + BLOCK, n * n) - 1), lambda c: child(F.col("start"), F.floor(c / n) * CELL + c % n, F.lit(0), no, F.floor(c / n), c % n))
    starts = F.array(child(F.lit(1), no, F.lit(0), no, no, no), child(F.lit(2), no, F.lit(0), no, no, no))
    steps = [(m, (m - 1) % 3 - 1, (m - 1) // 3 - 1) for m in range(1, 10)]
    moves = F.array(*[child(F.col("start"), F.col("first"), F.col("moves") * 16 + m, no, F.col("lx") + dx, F.col("ly") + dy) for m, dx, dy in steps])
    moves = F.filter(moves, lambda c: (c["lx"] >= 0) & (c["ly"] >= 0) & (c["lx"] < n) & (c["ly"] < n))
    tails = F.filter(F.array(*[child(F.col("start"), F.col("first"), F.col("moves"), F.lit(t), no, no) for t in range(hr.m + 1)]), lambda c: c["tail"] != F.col("rs"))
    kids = F.when(root & (F.col("block") == 0), F.concat(starts, anywhere)).when(root | lone, anywhere).otherwise(F.concat(moves, tails))
    return parents.select(*carry, "rs", F.lit(level).alias("level"), F.explode(kids).alias("c")).select(*carry, "rs", "level", "c.*")


def noisy_forest(
    counts: DataFrame,
    hr: Hierarchy,
    keep: tuple[int, ...],
    k: int,
    eps: float,
    rule: str = "adaptive",
    theta: float | None = None,
    delta: float = 0.1,
    renoise: bool | str = True,
    seed: str | int | None = 0,
    prune_root: bool = False,
    value: str = "weight",
    cut=None,
) -> DataFrame:
    """KEY, cnt (true), eps, noisy, theta (the threshold applied), sharp (that without slack), kept (its children were
    looked at), of the root and of every released node.  cnt is not part of a release.

    Level by level: children of survivors get noise with their level's budget; a node goes on if its noisy count
    reaches its threshold.  rule: 'adaptive' (by grid, level and kind, see theta_rows), 'fixed' (`theta`, 0 if not
    given), 'ngram' (each node splits what is left of the budget over its estimated height; threshold: one false child
    is expected at most; a node that has spent the rest of its budget ends), 'none'.  A node that ends above its level k is counted anew with the unused budget, if
    that is larger (renoise; 'combine': the mean of both weighted by their variances).
    cut(df, level): how to cut the lineage between levels; the survivors' table is small against the input.
    """
    spark = counts.sparkSession
    if cut is not None:
        counts = cut(counts.select(*KEY, value), -1)
    budget = level_budget(eps, k, "uniform" if rule == "ngram" else "geometric")
    truth = counts.where(F.col("rs").isin(*keep)).select(*KEY, F.col(value).alias("cnt"))
    limits = None
    if rule == "adaptive":
        cells = {rs: hr.cells(rs) ** 2 for rs in keep}
        rows = [(*a, b[3]) for a, b in zip(theta_rows(cells, k, budget, hr.m, delta), theta_rows(cells, k, budget, hr.m))]
        limits = F.broadcast(spark.createDataFrame(rows, "rs int, level int, kind string, theta double, sharp double"))
    fan = 9 + hr.m
    sums = counts.where(F.col("rs").isin(*keep) & (F.col("level") == 1)).groupBy("rs").agg(F.sum(value).alias("cnt"))
    level0 = _roots(spark, keep).join(sums, "rs", "left").withColumn("cnt", F.coalesce("cnt", F.lit(0.0)))
    out, survivors = None, None
    for level in range(k + 1):
        if level == 0:
            df = level0.withColumn("left", F.lit(float(eps)))
        else:
            df = candidates(survivors, hr, keep, level) if rule != "ngram" else candidates_with_budget(survivors, hr, keep, level)
            df = df.join(truth.where(F.col("level") == level).drop("level"), [x for x in KEY if x != "level"], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0.0)))
        own = F.col("own") if rule == "ngram" and level else F.lit(budget[level] if rule != "ngram" else eps / (k + 1))
        df = df.withColumn("eps", own)
        df = df.withColumn("noisy", F.col("cnt") + laplace(KEY, 1 / F.col("eps"), None if seed is None else f"{seed}-count"))
        leaf = (F.col("tail") >= 0) | F.lit(level == k)
        kind = F.when(F.col("level") == 0, "root").when((F.col("start") > 0) & (F.col("first") < 0), "start").otherwise("cell")
        if rule == "adaptive":
            df = df.withColumn("kind", kind).join(limits, ["rs", "level", "kind"], "left").drop("kind")
        elif rule == "fixed":
            df = df.withColumn("theta", F.lit(float(theta or 0.0)))
        elif rule == "ngram":
            df = df.withColumn("theta", F.lit(float(theta)) if theta is not None else F.ln(F.lit(fan / 2)) / F.col("eps"))
        else:
            df = df.withColumn("theta", F.lit(float("-inf")))
        if rule != "adaptive":
            df = df.withColumn("sharp", F.col("theta"))
        go = ~leaf & ((F.col("noisy") >= F.col("theta")) | F.lit(level == 0 and not prune_root))
        left = (F.col("left") if level else F.lit(float(eps))) - F.col("eps")
        if rule == "ngram":
            go = go & (left > 1e-12)
        df = df.withColumn("kept", go)
        if rule == "ngram":
            height = F.greatest(F.lit(1), F.least(F.lit(k - level), F.ceil(F.ln(F.greatest(F.col("noisy") / F.col("theta"), F.lit(1.000001))) / math.log(fan))))
            df = df.withColumn("left", left).withColumn("next", F.col("left") / height)
        elif renoise and level < k:
            unused = sum(budget[level + 1 :])
            if unused > budget[level]:
                again = F.col("cnt") + laplace(KEY, 1 / unused, None if seed is None else f"{seed}-again")
                if renoise == "combine":
                    a, b = budget[level] ** 2, unused**2
                    again = (F.col("noisy") * a + again * b) / (a + b)
                    spent = (a + b) ** 0.5
                else:
                    spent = unused
                ends = ~F.col("kept") & F.lit(level > 0)
                df = df.withColumn("noisy", F.when(ends, again).otherwise(F.col("noisy"))).withColumn("eps", F.when(ends, F.lit(spent)).otherwise(F.col("eps")))
        if cut is not None:
            df = cut(df, level)
        cols = [*NODE, "cnt", "eps", "noisy", "theta", "sharp", "kept"]
        out = df.select(*cols) if out is None else out.unionByName(df.select(*cols))
        survivors = df.where("kept")
        if rule == "ngram" and level < k:
            survivors = survivors.select(*NODE, "left", "next")
    return out


@dataclass(frozen=True)
class Run:
    """One of several noisy forests: its number, the number of its counts, and its choices as in noisy_forest."""

    run: int
    grp: int
    keep: tuple[int, ...]
    k: int
    eps: float
    rule: str = "adaptive"  # or 'fixed'
    theta: float | None = None
    delta: float = 0.1
    prune_root: bool = False

    def limits(self, hr: Hierarchy) -> list[tuple]:
        """run, rs, level, kind, theta, sharp, eps of the level, budget that is left below it, whether the level is the last."""
        budget = level_budget(self.eps, self.k)
        if self.rule == "adaptive":
            cells = {rs: hr.cells(rs) ** 2 for rs in self.keep}
            both = zip(theta_rows(cells, self.k, budget, hr.m, self.delta), theta_rows(cells, self.k, budget, hr.m))
            inner = [(*a, b[3]) for a, b in both]
        else:
            inner = [(rs, level, kind, float(self.theta or 0.0), float(self.theta or 0.0)) for rs in self.keep for level in range(self.k) for kind in ("root", "start", "cell")]
        inner = [(*x[:3], -math.inf if x[1] == 0 and not self.prune_root else x[3], *x[3:]) for x in inner]
        rows = [(*x, budget[x[1]], sum(budget[x[1] + 1 :]), False) for x in inner]
        last = None if self.rule == "adaptive" else float(self.theta or 0.0)
        rows += [(rs, self.k, "cell", last, last, last, budget[self.k], 0.0, True) for rs in self.keep]
        return [(self.run, *x) for x in rows]


def looked_up(counts: dict[int, DataFrame], value: str = "weight") -> Callable[[int, DataFrame | None], DataFrame]:
    """The counts of a level, for noisy_forests, from tables of all counts of each number grp."""
    truth = reduce(DataFrame.unionByName, [df.select(F.lit(g).alias("grp"), *KEY, F.col(value).alias("cnt")) for g, df in counts.items()])

    def at(level: int, parents: DataFrame | None) -> DataFrame:
        here = truth.where(F.col("level") == level)
        if parents is None:
            return here
        up = parents.select("grp", "rs", F.col("start").alias("p_start"), F.col("first").alias("p_first"), F.col("moves").alias("p_moves")).distinct()
        return with_parent(here).join(up, ["grp", "rs", "p_start", "p_first", "p_moves"], "left_semi")

    return at


def noisy_forests(counts: dict[int, DataFrame] | Callable[[int, DataFrame | None], DataFrame], hr: Hierarchy, runs: list[Run], seed: str | int, value: str = "weight", cut=None) -> DataFrame:
    """run and the columns of noisy_forest for several forests at once, level by level, each the same as it is alone.

    counts: the counts of each number grp, of which several runs may use one, or a function that gives grp, KEY, cnt of a
    level's nodes, of those below the given nodes of the level above.  All runs draw from one seed, so the
    same node's noise is the same number scaled by each run's budget: for experiments, where the seed is known anyway.
    A node's true count is looked up only where its parent has survived in some run, so that what is shuffled on a
    level is of the size of the forests, not of the counts.
    """
    spark = SparkSession.active()
    at_level = counts if callable(counts) else looked_up(counts, value)
    deal = ("run", "grp")
    schema = "run int, grp int, rs int, level int, start int, first long, moves long, tail int, lx int, ly int"
    level0 = spark.createDataFrame([(r.run, r.grp, rs, 0, 0, -1, 0, -1, -1, -1) for r in runs for rs in r.keep], schema)
    sums = at_level(1, None).groupBy("grp", "rs").agg(F.sum("cnt").alias("cnt"))
    rows = [x for r in runs for x in r.limits(hr)]
    limits = F.broadcast(spark.createDataFrame(rows, "run int, rs int, level int, kind string, bar double, theta double, sharp double, own double, unused double, last boolean"))
    out, survivors = None, None
    for level in range(max(r.k for r in runs) + 1):
        if level == 0:
            df = level0.join(sums, ["grp", "rs"], "left")
        else:
            df = candidates(survivors, hr, tuple(hr.grids), level, deal)
            here = at_level(level, survivors if level > 1 else None)
            at = ["grp", *(x for x in KEY if x != "level")]
            df = df.join(here.select(*at, "cnt"), at, "left")
        kind = F.when(F.col("level") == 0, "root").when((F.col("start") > 0) & (F.col("first") < 0), "start").otherwise("cell")
        df = df.withColumns({"cnt": F.coalesce("cnt", F.lit(0.0)), "kind": kind}).join(limits, ["run", "rs", "level", "kind"], "left")
        df = df.withColumn("noisy", F.col("cnt") + laplace(KEY, 1 / F.col("own"), f"{seed}-count"))
        kept = (F.col("tail") < 0) & ~F.col("last") & F.coalesce(F.col("noisy") >= F.col("bar"), F.lit(False))
        df = df.withColumn("kept", kept)
        ends = ~F.col("kept") & ~F.col("last") & (F.col("level") > 0) & (F.col("unused") > F.col("own"))
        again = F.col("cnt") + laplace(KEY, 1 / F.col("unused"), f"{seed}-again")
        df = df.withColumns({"noisy": F.when(ends, again).otherwise(F.col("noisy")), "eps": F.when(ends, F.col("unused")).otherwise(F.col("own"))})
        df = df.select(*deal, *NODE, "cnt", "eps", "noisy", "theta", "sharp", "kept")
        if cut is not None:
            df = cut(df, level)
        out = df if out is None else out.unionByName(df)
        survivors = df.where("kept")
    return out.drop("grp")


def candidates_with_budget(parents: DataFrame, hr: Hierarchy, keep: tuple[int, ...], level: int) -> DataFrame:
    """As candidates, each child with the budget its parent gives (own) and what is left on its path (left)."""
    up = parents.withColumn("rs2", F.struct("rs", "left", "next"))
    kids = candidates(up.select(*NODE), hr, keep, level)
    p = parents.select("rs", F.col("start").alias("ps"), F.col("first").alias("pf"), F.col("moves").alias("pm"), "left", F.col("next").alias("own"))
    return with_parent(kids).join(p, (kids.rs == p.rs) & (F.col("p_start") == F.col("ps")) & (F.col("p_first") == F.col("pf")) & (F.col("p_moves") == F.col("pm"))).drop(p.rs).drop("ps", "pf", "pm", "p_start", "p_first", "p_moves")


def false_nodes(noisy: DataFrame) -> DataFrame:
    """rs, level, nodes, false_nodes: released inner nodes, and those among them with a true count of 0."""
    return noisy.where("kept and level > 0").groupBy("rs", "level").agg(F.count(F.lit(1)).alias("nodes"), F.count_if(F.col("cnt") == 0).alias("false_nodes"))


def tree_error(noisy: DataFrame, counts: DataFrame, value: str = "weight") -> DataFrame:
    """rs, error: squared error over the nodes of levels 1..; a node that was not released counts as 0."""
    a = noisy.where("level > 0").select(*KEY, F.col("noisy").alias("a"))
    keep = noisy.where("level = 0").select("rs").distinct()
    b = counts.join(keep, "rs").select(*KEY, F.col(value).alias("b"))
    both = a.join(b, KEY, "full_outer")
    return both.groupBy("rs").agg(F.sum((F.coalesce("a", F.lit(0.0)) - F.coalesce("b", F.lit(0.0))) ** 2).alias("error"))


def prune_precision(noisy: DataFrame) -> DataFrame:
    """level, pruned, justified: of the cut inner nodes the share whose true count is under the threshold without slack."""
    ends = noisy.where("not kept and tail < 0 and level > 0 and sharp is not null")
    return ends.groupBy("level").agg(F.count(F.lit(1)).alias("pruned"), F.avg((F.col("cnt") < F.col("sharp")).cast("double")).alias("justified"))
