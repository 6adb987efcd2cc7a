"""End to end: map, choose the model privately, map again on the kept grids, count, add noise, repair, sample."""

from __future__ import annotations

import secrets
import tempfile
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass, replace
from functools import reduce
from threading import Lock

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.grid import Hierarchy
from ..functions.privacy import Ledger, level_budget
from ..operators import consistency, forest, mapping, places, prune, sampler, select


@dataclass(frozen=True)
class Config:
    """All choices of a run.  World, length limit and window are constants of the release, never taken from the data."""

    hr: Hierarchy
    eps: float = 1.0
    eps_s: float | None = None
    model: str = "selected"  # or 'full', or 'only:m'
    k: int | str = "auto"
    k_max: int = 8
    delta: float = 0.1
    pruning: str = "adaptive"
    theta: float | None = None
    privacy: str = "laplace"  # or 'none'
    alpha: float = 1.2
    window: int | str | None = 6  # 'auto': from mean_length
    mean_length: float | None = None  # of a trip; a public figure
    l_max: int = 60
    hysteresis: int = 3
    emit: str = "hinge"
    downshift: str = "printed"
    metric: str = "chebyshev"
    policy: str = "largest_supported"
    test: str = "square"
    prune_root: bool = False
    refine: str = "weighted"
    fallback: str = "uniform"
    seed: int | None = None  # a secret one; a fixed seed makes the noise public, for tests and experiments only

    def __post_init__(self) -> None:
        if self.window == "auto":
            if self.mean_length is None:
                raise ValueError("window 'auto' needs a public mean_length")
            object.__setattr__(self, "window", auto_window(self.mean_length))
        s = self.budget_s
        if not (self.eps > 0 and 0 < s < self.eps and self.alpha > 1 and 0 < self.delta < 1 and self.hr.m >= 1):
            raise ValueError("need eps > 0, 0 < eps_s < eps, alpha > 1, 0 < delta < 1 and a grid")
        if self.k != "auto" and int(self.k) < 2 or (self.window or 0) < 0 or self.l_max < 1:
            raise ValueError("need k >= 2, window >= 0 and l_max >= 1")

    @property
    def budget_s(self) -> float:
        return 0.1 * self.eps if self.eps_s is None else self.eps_s


def auto_window(mean_length: float) -> int:
    """About a quarter of the mean length, which has to be a public figure."""
    return round(mean_length / 4)


def cutter(spark: SparkSession):
    """A function that writes a table of the model's size to the shared folder and reads it back; its drop() deletes all it wrote.

    The folder is that of spark.checkpoint.dir, else one in the warehouse; one of this machine only where no other takes part.
    """
    top = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not top:
        top = tempfile.mkdtemp(prefix="trajsyn-cut-") if spark.sparkContext.master.startswith("local") else spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/trajsyn-cut"
    run = f"{top.rstrip('/')}/cut-{uuid.uuid4().hex}"

    written: list[tuple[int, str]] = []

    def cut(df: DataFrame, step: int) -> DataFrame:
        path = f"{run}/{step}-{uuid.uuid4().hex[:8]}"
        df.write.parquet(path)
        written.append((step, path))
        return spark.read.schema(df.schema).parquet(path)

    def gathered(step: int, schema) -> DataFrame:
        """All tables of a step, which have one schema, as one."""
        return spark.read.schema(schema).parquet(*[path for at, path in written if at == step])

    def drop() -> None:
        path = spark._jvm.org.apache.hadoop.fs.Path(run)
        path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(path, True)

    cut.drop, cut.folder, cut.gathered = drop, run, gathered
    return cut


@dataclass
class Learnt:
    keep: tuple[int, ...]
    k: int
    tree: DataFrame  # KEY, prob, value
    noisy: DataFrame | None
    ledger: Ledger
    seconds: dict[str, float]


def counter(traj: DataFrame, cut) -> Callable[[Config, tuple[int, ...] | None, int], DataFrame]:
    """A function that counts a trajectory table's grams on the kept grids, up to a height, in the way of a configuration.

    Equal counts are taken and written once, however many models are learnt from them, also by several threads, and so are
    the tokens that they are taken from.
    """
    locks, done = {}, {}

    def once(key: tuple, make: Callable[[], DataFrame]) -> DataFrame:
        with locks.setdefault(key, Lock()):
            if key not in done:
                done[key] = cut(make(), 0)
            return done[key]

    def counted(c: Config, keep: tuple[int, ...] | None, k: int) -> DataFrame:
        how = {"hysteresis": c.hysteresis, "downshift": c.downshift, "metric": c.metric}
        key = (c.hr, keep or tuple(c.hr.grids), c.emit, *how.values())
        tokens = lambda: once(key, lambda: mapping.segments(mapping.map_trajectories(traj, c.hr, keep, **how), c.hr, c.emit))
        return once((*key, k), lambda: forest.count(tokens(), k))

    return counted


def learn(traj: DataFrame, c: Config, cut=None, counted=None) -> Learnt:
    """The model of a configuration, with the privacy ledger and the seconds of each stage.

    `counted`: a counter() of traj that several runs share.  `noisy` still holds true counts, and so do the working
    files of `cut` and `counted`: none is part of a release.
    """
    spark = traj.sparkSession
    cut = cut or cutter(spark)
    counted = counted or counter(traj, cut)
    ledger, took = Ledger(c.eps), {}

    t = time.perf_counter()
    keep, k = tuple(c.hr.grids), c.k
    if c.model.startswith("only:"):
        keep = (int(c.model[5:]),)
    if c.privacy == "none":
        k = 4 if k == "auto" else int(k)
        counts = counted(c, keep, k)
        took["preprocess"] = time.perf_counter() - t
        levels = counts.where("level > 0")
        return Learnt(keep, k, levels.withColumn("value", F.col("weight")), None, ledger, took)
    if c.model == "selected" or k == "auto":
        roots = forest.root_counts(counted(c, None, 2))
        took["preprocess"] = time.perf_counter() - t
        t = time.perf_counter()
        ledger.spend("selection", c.budget_s)
        noisy = {r["rs"]: r["noisy"] for r in select.noisy_roots(roots, c.hr, c.budget_s, c.seed).collect()}
        got = select.choose(noisy, c.hr, c.eps, c.budget_s, c.k_max, c.policy, test=c.test)
        keep = got.keep if c.model == "selected" else keep
        k = got.k if k == "auto" else int(k)
        took["select"] = time.perf_counter() - t
        t = time.perf_counter()
    k = int(k)
    counts = counted(c, keep, k)
    took["preprocess"] = took.get("preprocess", 0) + time.perf_counter() - t
    t = time.perf_counter()
    eps_r = c.eps - c.budget_s
    for level, e in enumerate(level_budget(eps_r, k, "uniform" if c.pruning == "ngram" else "geometric")):
        ledger.spend("counts", e, level=level)
    noisy = prune.noisy_forest(counts, c.hr, keep, k, eps_r, c.pruning, c.theta, c.delta, seed=c.seed, prune_root=c.prune_root, cut=cut)
    tree = consistency.repaired(noisy, k, cut)
    ledger.check()
    took["sanitise"] = time.perf_counter() - t
    return Learnt(keep, k, tree, noisy, ledger, took)


def learn_runs(traj: DataFrame, configs: dict[str, Config], cut, counted=None) -> tuple[DataFrame, dict[str, int]] | None:
    """(run, KEY, value of the trees of several configurations, run being a configuration's place, and their heights), each
    tree as learn() gives it; None where they cannot share their stages.

    For experiments: they share one fixed seed and a hierarchy, and no run's ledger is kept.  Trips are mapped for several
    sets of kept grids in one pass, all forests get their noise in one pass by level, and a level's grams are counted
    below the nodes that have survived.  `counted` isn't used: no forest takes all of its counts.
    """
    every = list(configs.values())
    private = [c for c in every if c.privacy != "none"]
    if len({(c.hr, c.seed, c.hysteresis, c.downshift, c.metric, c.emit) for c in every}) > 1 or every[0].seed is None or any(c.pruning not in ("adaptive", "fixed") for c in private):
        return None
    hr, seed, spark = every[0].hr, every[0].seed, traj.sparkSession
    asks = sorted({c.budget_s for c in private if c.model == "selected" or c.k == "auto"})
    alone = lambda c: (int(c.model[5:]),) if c.model.startswith("only:") else tuple(hr.grids)
    top = max(4 if c.privacy == "none" and c.k == "auto" else max(c.k_max, 2) if c.k == "auto" else int(c.k) for c in every)
    how = {"hysteresis": every[0].hysteresis, "downshift": every[0].downshift, "metric": every[0].metric, "emit": every[0].emit}
    kept, placed, ones = [], [], []

    def place(keeps: set[tuple[int, ...]]) -> None:
        new = {len(kept) + i: keep for i, keep in enumerate(sorted(keeps - set(kept)))}
        if new:
            kept.extend(new.values())
            placed.append(cut(places.of_points(traj, hr, new, top, **how), 0))
            ones.append(cut(places.level_counts(placed[-1], top, 1), 0))

    place({alone(c) for c in every if c.privacy == "none" or c.model != "selected"} | ({tuple(hr.grids)} if asks else set()))
    noisy: dict[float, dict[int, float]] = {s: {} for s in asks}
    if asks:
        roots = ones[0].where(F.col("grp") == kept.index(tuple(hr.grids))).groupBy("rs").agg(F.sum("cnt").alias("weight"))
        for r in reduce(DataFrame.unionByName, [select.noisy_roots(roots, hr, s, seed).withColumn("s", F.lit(s)) for s in asks]).collect():
            noisy[r["s"]][r["rs"]] = r["noisy"]
    shapes = []
    for c in every:
        keep, k = alone(c), c.k
        if c.privacy == "none":
            k = 4 if k == "auto" else k
        elif c.model == "selected" or k == "auto":
            got = select.choose(noisy[c.budget_s], hr, c.eps, c.budget_s, c.k_max, c.policy, test=c.test)
            keep, k = got.keep if c.model == "selected" else keep, got.k if k == "auto" else k
        shapes.append((keep, int(k)))
    place({keep for keep, _ in shapes})
    every_place, first = (reduce(DataFrame.unionByName, dfs) for dfs in (placed, ones))

    def counts(level: int, parents: DataFrame | None) -> DataFrame:
        return first if level == 1 else places.level_counts(every_place, top, level, parents)

    parts, heights = [], {name: k for name, (_, k) in zip(configs, shapes)}
    runs = [prune.Run(i, kept.index(keep), keep, k, c.eps - c.budget_s, c.pruning, c.theta, c.delta, c.prune_root) for i, (c, (keep, k)) in enumerate(zip(every, shapes)) if c.privacy != "none"]
    if runs:
        forests = prune.noisy_forests(counts, hr, runs, seed, cut=cut)
        parts.append(consistency.repaired_runs(forests, {r.run: r.k for r in runs}, cut).select("run", *forest.KEY, "value"))
    for i, (c, (keep, k)) in enumerate(zip(every, shapes)):
        if c.privacy == "none":
            own = every_place.where(F.col("grp") == kept.index(keep))
            parts.append(places.counts_up_to(own, top, k).select(F.lit(i).alias("run"), *forest.KEY, F.col("cnt").alias("value")))
    return reduce(DataFrame.unionByName, parts), heights


def drawn(spark: SparkSession, model: sampler.Model, c: Config, n: int) -> DataFrame:
    """uid, tid, pos, x, y of n trips from a model, by the sampling choices of c."""
    seed = secrets.randbits(62) if c.seed is None else c.seed
    return sampler.to_points(sampler.sample(spark, model, n, c.l_max, seed, c.alpha, c.window, c.refine, c.fallback), c.hr)


def synthesise(traj: DataFrame, c: Config, n: int, counted=None) -> tuple[DataFrame, Learnt]:
    """(uid, tid, pos, x, y of n synthetic trips, the model without any true count).

    The working files, which hold true counts, are deleted before the trips are handed out; the released tree stays.
    The files of a counter handed in are its owner's to delete.
    A tree too large to broadcast is sampled by joins, in the same law.
    """
    spark = traj.sparkSession
    got, release = released(traj, c, counted)
    if sampler.compiles(got.tree):
        return drawn(spark, sampler.compile_model(got.tree, c.hr, got.k), c, n), got
    return drawn_by_joins(got, c, n, release), got


def released(traj: DataFrame, c: Config, counted=None) -> tuple[Learnt, Callable]:
    """(the model without any true count, the cutter of the released tree); the working files are deleted."""
    spark = traj.sparkSession
    work, release = cutter(spark), cutter(spark)
    try:
        got = learn(traj, c, work, counted)
        got.tree, got.noisy = release(got.tree, 0), None
    finally:
        work.drop()
    return got, release


def drawn_by_joins(got: Learnt, c: Config, n: int, cut) -> DataFrame:
    seed = secrets.randbits(62) if c.seed is None else c.seed
    tokens = sampler.sample_frontier(got.tree, c.hr, got.k, n, c.l_max, seed, "value", c.alpha, c.window, c.refine, c.fallback, cut=cut)
    return sampler.to_points(tokens, c.hr)


def ablations(c: Config) -> dict[str, Config]:
    """The compared configurations: one part changed at a time."""
    return {
        "selected": c,
        "full": replace(c, model="full"),
        "coarsest": replace(c, model=f"only:{c.hr.m - 1}"),
        "nonprivate": replace(c, model="full", privacy="none"),
        "fixed": replace(c, pruning="fixed", theta=0.0),
        "ngram": replace(c, pruning="ngram"),
        "nodir": replace(c, window=0),
    }
