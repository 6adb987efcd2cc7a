"""The experiments on the given tables: utility of each configuration, sweeps, and timings, as small result tables."""

from __future__ import annotations

import secrets
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.grid import Hierarchy
from ..operators import baseline, forest, mapping, metrics, prune, sampler, select
from ..operators import tally as tl
from ..sources import fixtures as fx
from .synthesise import Config, Learnt, ablations, counter, cutter, drawn_by_joins, learn, learn_runs, released, synthesise

EVENTS = Hierarchy(fx.EVENTS_V1, 6, fx.EVENTS_WORLD)
WIDE = Hierarchy(fx.EVENTS_V1, 6, fx.WIDE_WORLD)
ORDERS = Hierarchy(fx.ORDERS_V1, 6, fx.ORDERS_WORLD)
EPSILONS = (0.1, 0.3, 0.5, 1.0, 2.0, 4.0, 8.0, 16.0)  # the published ones, and those that 150 individuals need
TABLE = "run string, metric string, m int, p int, value double"


@dataclass(frozen=True)
class Truth:
    """What synthetic sets are compared with: measures of the raw set, each written once."""

    of: tl.Measures
    diameters: DataFrame
    regions: DataFrame
    ends: DataFrame
    patterns: dict[tuple[int, int], DataFrame]  # (grid, how many)


def truth(raw: DataFrame, hr: Hierarchy, trip_side: int, cut, patterns: tuple[tuple[int, int], ...] = ((4, 1000),), least: int = 0) -> Truth:
    """Measures of the raw trips of more than `least` points."""
    of = tl.Measures(hr, hr.side(4), trip_side, tuple(m for m, _ in patterns), least)
    rows = cut(tl.of_points(raw, of), 0)
    regions = cut(tl.start_regions(rows), 0)
    tops = {(m, p): cut(tl.top_patterns(rows, m, p, of), 0) for m, p in patterns}
    return Truth(of, cut(tl.diameter_hist(rows, of), 0), regions, cut(tl.trip_dist(rows, regions), 0), tops)


def utility(rows: DataFrame, of: Truth, run: str) -> DataFrame:
    """run, metric, m, p, value: the three utility measures of a synthetic set's tallies against the raw one."""
    measures = [
        ("e_diameter", 0, 0, metrics.jsd(tl.diameter_hist(rows, of.of), of.diameters, ["bucket"]), "jsd"),
        ("e_trip", 0, 0, metrics.trip_divergence(tl.trip_dist(rows, of.regions), of.ends, of.regions), "e_trip"),
    ]
    for (m, p), top in of.patterns.items():
        measures.append(("f1", m, p, metrics.f1(tl.top_patterns(rows, m, p, of.of), top), "f1"))
    parts = [df.select(F.lit(run).alias("run"), F.lit(metric).alias("metric"), F.lit(m).alias("m"), F.lit(p).alias("p"), F.col(value).cast("double").alias("value")) for metric, m, p, df, value in measures]
    return reduce(DataFrame.unionByName, parts)


def measured(spark: SparkSession, model: sampler.Model, c: Config, n: int, of: Truth, run: str, work, cut) -> DataFrame:
    """Utility of n trips sampled from a model, by the sampling choices of c."""
    seed = secrets.randbits(62) if c.seed is None else c.seed
    rows = work(tl.of_sample(spark, model, n, c.l_max, seed, c.alpha, c.window, c.refine, c.fallback, of.of), 1)
    return cut(utility(rows, of, run), 2)


def side_by_side(jobs: list[Callable[[], DataFrame]], at_once: int = 4) -> DataFrame:
    """Union of the small tables of independent jobs, some at a time: on tables of the model's size a run is fixed cost of its
    many stages, which other runs can fill.  In the order of the jobs, so the number at once changes no result."""
    with ThreadPoolExecutor(at_once) as pool:
        parts = list(pool.map(lambda job: job(), jobs))
    return reduce(DataFrame.unionByName, parts)


def run_configs(traj: DataFrame, configs: dict[str, Config], hr: Hierarchy, trip_side: int, patterns: tuple[tuple[int, int], ...] = ((4, 1000),), n: int | None = None) -> DataFrame:
    """Utility of each configuration's synthetic set; as many trips as the raw set has (n: another number)."""
    return compared(traj, configs, {name: (name, c) for name, c in configs.items()}, hr, trip_side, patterns, n)


def compared(traj: DataFrame, models: dict[str, Config], sets: dict[str, tuple[str, Config]], hr: Hierarchy, trip_side: int, patterns: tuple[tuple[int, int], ...] = ((4, 1000),), n: int | None = None, least: int = 0) -> DataFrame:
    """Utility of synthetic sets, each named after the model it is sampled from and the choices of its sampling.

    Models of one seed share their stages: on tables of the model's size a stage is fixed cost, so all forests take a
    level together, and all sets are compared in one plan.  The results are those of one model and one set after the other.
    """
    spark = traj.sparkSession
    work, cut = cutter(spark), cutter(spark)
    raw = work(traj, 0)
    n = n or raw.select("uid", "tid").distinct().count()
    counted, names = counter(raw, work), list(sets)
    tops = {m: max(p for other, p in patterns if other == m) for m, _ in patterns}

    def rows_of(model: sampler.Model | sampler.Flat, c: Config, name: str) -> None:
        seed = secrets.randbits(62) if c.seed is None else c.seed
        told(tl.top_of_sample(spark, model, n, c.l_max, seed, c.alpha, c.window, c.refine, c.fallback, of.of, tops), name)

    def told(rows: DataFrame, name: str) -> None:
        work(rows.select(F.lit(names.index(name)).alias("run"), *tl.KEYS, "n"), 5)

    def job(model: str) -> None:
        c, mine = models[model], {name: one for name, (by, one) in sets.items() if by == model}
        if shared is None:
            got, release = released(raw, c, counted)
            tree, k = got.tree, got.k
        else:
            tree, k, release = trees.where(F.col("run") == list(models).index(model)).drop("run"), shared[1][model], work
        if sampler.compiles(tree):
            flat = sampler.compile_flat(tree, hr, k)
            for name, one in mine.items():
                rows_of(flat, one, name)
            return
        for name, one in mine.items():
            told(tl.of_points(drawn_by_joins(Learnt((), k, tree, None, None, {}), one, n, release), of.of), name)

    try:
        with ThreadPoolExecutor(6) as pool:
            truths = pool.submit(truth, raw, hr, trip_side, work, patterns, least)
            shared = learn_runs(raw, models, work, counted)
            trees = shared and work(shared[0].where("value > 0 and level > 0"), 3)
            of = truths.result()
            list(pool.map(job, models))
        rows = work.gathered(5, f"run int, {tl.ROWS}")
        runs = spark.createDataFrame(list(enumerate(names)), "id int, run string")
        every = tl.utilities(rows, runs.select(F.col("id").alias("run")), of.of, of.diameters, of.regions, of.ends, of.patterns)
        out = every.withColumnRenamed("run", "id").join(F.broadcast(runs), "id")
        return cut(out.select("run", "metric", "m", "p", "value"), 2)
    finally:
        work.drop()


def repeated(traj: DataFrame, c: Config, hr: Hierarchy, trip_side: int, sets: int = 5, n: int = 50_000, patterns: tuple[tuple[int, int], ...] = ((4, 1000),)) -> DataFrame:
    """metric, m, p, mean, std over `sets` sets of n trips sampled from one model, against exact-size raw samples by hash rank.

    With fewer than n raw trips all of them are compared with sets of up to five times their number.
    """
    spark = traj.sparkSession
    work, cut = cutter(spark), cutter(spark)
    raw = work(traj, 0)
    trips = raw.select("uid", "tid").distinct()
    have = trips.count()
    size = min(n, 5 * have)
    got = learn(raw, c, work)
    model = sampler.compile_model(got.tree, hr, got.k)
    whole = truth(raw, hr, trip_side, work, patterns) if have <= n else None

    def job(i: int) -> DataFrame:
        some = trips.orderBy(F.xxhash64("uid", "tid", F.lit(i))).limit(n)
        of = whole or truth(work(raw.join(some, ["uid", "tid"], "left_semi"), 0), hr, trip_side, work, patterns)
        return measured(spark, model, replace(c, seed=(c.seed or 0) + i), size, of, f"set{i}", work, cut)

    try:
        out = side_by_side([lambda i=i: job(i) for i in range(sets)])
    finally:
        work.drop()
    return out.groupBy("metric", "m", "p").agg(F.avg("value").alias("mean"), F.stddev_samp("value").alias("std"))


def gain(a: DataFrame, b: DataFrame) -> DataFrame:
    """metric, m, p, gain of runs a over b: share of b's error that is gone, or relative rise of a score."""
    j = a.select("metric", "m", "p", F.col("value").alias("a")).join(b.select("metric", "m", "p", F.col("value").alias("b")), ["metric", "m", "p"])
    return j.withColumn("gain", F.when(F.col("b") == 0, None).when(F.col("metric") == "f1", F.col("a") / F.col("b") - 1).otherwise(1 - F.col("a") / F.col("b")))


def timed(job, runs: int = 5) -> float:
    """Mean seconds of a job that gives a DataFrame, written to nowhere."""
    took = []
    for _ in range(runs):
        t = time.perf_counter()
        job().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - t)
    return sum(took) / runs


def selection_table(roots: dict[int, float], hr: Hierarchy, ks: tuple[int, ...], epsilons: tuple[float, ...], spark: SparkSession) -> DataFrame:
    """k, eps, grids: the grids worth their noise at each height and budget."""
    rows = [(k, e, ",".join(str(x) for x in sorted(select.best_subset(roots, hr, 0.9 * e, k)))) for k in ks for e in epsilons]
    return spark.createDataFrame(rows, "k int, eps double, grids string")


def w2_grid_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Uniform-grid baseline by grid from coarse to fine: divergence of diameters, longest rebuilt trip, seconds; grids over the cap are not run."""
    raw = fx.traj_events(spark, sf_dir)
    cut = cutter(spark)
    raw = cut(raw, 0)
    rows = []
    for m in (5, 4, 3, 2):
        t = time.perf_counter()
        tree = baseline.sanitise(raw, EVENTS, m, l_max=20, k=3, eps=16.0, cap=400_000, cut=cut)
        if tree is None:
            rows += [("grid", "not_run", m, 0, 1.0)]
            continue
        whole = cut(baseline.reconstruct(tree, 20, 3, cut=cut), 9)
        syn = cut(baseline.expand(whole, EVENTS, m), 10)
        rows.append(("grid", "seconds", m, 0, time.perf_counter() - t))
        rows.append(("grid", "e_diameter", m, 0, metrics.e_diameter(syn, raw, EVENTS.side(4)).first()[0]))
        rows.append(("grid", "max_length", m, 0, float(metrics.max_length(syn).first()[0] or 0)))
    return spark.createDataFrame(rows, TABLE)


def w4_utility(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The engine against the uniform-grid baseline on each of the grids 5 to 3, on all three measures (run: engine, baseline/grid,
    and gain/grid: share of the baseline's error that is gone, relative rise of its F1)."""
    cut = cutter(spark)
    raw = cut(fx.traj_events(spark, sf_dir), 0)
    patterns = tuple((m, 1000) for m in (6, 5, 4, 3, 2))
    of = truth(raw, EVENTS, 4 * EVENTS.v1, cut, patterns)

    def engine() -> DataFrame:
        n = raw.select("uid", "tid").distinct().count()
        syn, _ = synthesise(raw, Config(EVENTS, seed=0, eps=16.0, l_max=32), n)
        return cut(utility(cut(tl.of_points(syn, of.of), 1), of, "engine"), 2)

    def grid(m: int) -> DataFrame:
        tree = baseline.sanitise(raw, EVENTS, m, l_max=20, k=3, eps=16.0, cut=cut)
        if tree is None:
            return spark.createDataFrame([(f"baseline/{m}", "not_run", m, 0, 1.0)], TABLE)
        syn = cut(baseline.expand(cut(baseline.reconstruct(tree, 20, 3, cut=cut), 9), EVENTS, m), 10)
        return cut(utility(cut(tl.of_points(syn, of.of), 11), of, f"baseline/{m}"), 11)

    out = cut(side_by_side([engine, *(lambda m=m: grid(m) for m in (5, 4, 3))]), 12)
    ours = out.where("run = 'engine'")
    for m in (5, 4, 3):
        rise = gain(ours, out.where(F.col("run") == f"baseline/{m}")).select(F.lit(f"gain/{m}").alias("run"), "metric", "m", "p", F.col("gain").alias("value"))
        out = out.unionByName(rise)
    return out


def w6_model_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Selected model, private full model of the same height, coarsest grid, and no privacy, over eps on both tables (run: table/model/eps)."""
    jobs = []
    for name, traj, c, side in (
        ("events", fx.traj_events(spark, sf_dir), Config(EVENTS, seed=0, l_max=32), 4 * EVENTS.v1),
        ("orders", fx.traj_orders(spark, sf_dir), Config(ORDERS, seed=0, l_max=105, window=10), 20 * ORDERS.v1),
    ):
        configs = {f"{name}/nonprivate": ablations(c)["nonprivate"]}
        for eps in EPSILONS:
            all_ = ablations(replace(c, eps=eps))
            configs |= {f"{name}/{model}/{eps:g}": all_[model] for model in ("selected", "full", "coarsest")}
        jobs.append(lambda traj=traj, configs=configs, hr=c.hr, side=side: run_configs(traj, configs, hr, side, ((4, 1000), (5, 10000))))
    return side_by_side(jobs)


def w7_pruning_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Adaptive, fixed and n-gram pruning on both tables (run: table/pruning)."""
    jobs = []
    for name, traj, c, side in (
        ("events", fx.traj_events(spark, sf_dir), Config(EVENTS, seed=0, eps=16.0, l_max=32), 4 * EVENTS.v1),
        ("orders", fx.traj_orders(spark, sf_dir), Config(ORDERS, seed=0, eps=8.0, l_max=105, window=10), 20 * ORDERS.v1),
    ):
        all_ = ablations(c)
        configs = {f"{name}/{k}": all_[k] for k in ("selected", "fixed", "ngram")}
        jobs.append(lambda traj=traj, configs=configs, hr=c.hr, side=side: run_configs(traj, configs, hr, side))
    return side_by_side(jobs)


def w7_false_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Released inner nodes whose true count is 0, by pruning rule."""
    cut = cutter(spark)
    counts = cut(forest.build(fx.traj_events(spark, sf_dir), EVENTS, 3, keep=(3, 4, 5)), 0)
    out = None
    for rule in ("adaptive", "fixed", "ngram"):
        noisy = prune.noisy_forest(counts, EVENTS, (3, 4, 5), 3, 8.0, rule, cut=cut)
        one = prune.false_nodes(noisy).select(F.lit(rule).alias("rule"), "rs", "level", "nodes", "false_nodes")
        out = one if out is None else out.unionByName(one)
    return out


def w8_direction_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Utility by direction window 0 to 32, without privacy and at eps 0.5 and 0.1 (run: table/privacy/window).

    One model is learnt for each privacy setting, from all trips; of the short-trip table only synthetic trips of
    more than 15 points are compared, and raw ones alike.
    """
    jobs = []
    for name, traj, c, side, least in (
        ("events", fx.traj_events(spark, sf_dir), Config(EVENTS, seed=0, l_max=32), 4 * EVENTS.v1, 15),
        ("orders", fx.traj_orders(spark, sf_dir), Config(ORDERS, seed=0, l_max=105), 20 * ORDERS.v1, 0),
    ):
        models = {"np": replace(c, privacy="none", model="full", k=3), "0.5": replace(c, eps=0.5), "0.1": replace(c, eps=0.1)}
        sets = {f"{name}/{label}/{w}": (label, replace(one, window=w)) for label, one in models.items() for w in (0, 4, 8, 16, 24, 32)}
        jobs.append(lambda traj=traj, models=models, sets=sets, hr=c.hr, side=side, least=least: compared(traj, models, sets, hr, side, least=least))
    return side_by_side(jobs)


def w10_repeated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean and deviation of the measures over five sets of trips of one model of the short trips."""
    return repeated(fx.traj_events(spark, sf_dir), Config(EVENTS, seed=0, eps=16.0, l_max=32), EVENTS, 4 * EVENTS.v1)


def synthetic(spark: SparkSession, sf_dir: str, n: int = 500) -> DataFrame:
    """Tokens' points of n trips sampled from the non-private forest of the short trips."""
    return synthesise(fx.traj_events(spark, sf_dir), Config(EVENTS, seed=0, privacy="none", model="full", k=3, l_max=32), n)[0]


def consistent_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Repaired private tree of the long trips."""
    return learn(fx.traj_orders(spark, sf_dir), Config(ORDERS, seed=0, eps=8.0, l_max=105)).tree


def rebuilt(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sequences that the baseline rebuilds on grid 4."""
    cut = cutter(spark)
    tree = baseline.sanitise(fx.traj_events(spark, sf_dir), EVENTS, 4, l_max=20, k=3, eps=16.0, cut=cut)
    return baseline.reconstruct(tree, 20, 3, cut=cut)


def tokens_of(traj: DataFrame, hr: Hierarchy, emit: str = "hinge", **how) -> DataFrame:
    return mapping.segments(mapping.map_trajectories(traj, hr, **how), hr, emit)
