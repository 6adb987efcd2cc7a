"""Several models at once give the results of one after the other."""

from __future__ import annotations

import numpy as np
import pytest

from trajsyn.functions.grid import Hierarchy
from trajsyn.operators import forest, prune, sampler
from trajsyn.plans import workloads
from trajsyn.plans.synthesise import Config, cutter, learn, learn_runs

HR = Hierarchy(1000, 4, 8000)


@pytest.fixture(scope="module")
def trips(spark, tmp_path_factory):
    rng = np.random.default_rng(0)
    steps = rng.integers(-1500, 1501, (60, 20, 2)).cumsum(axis=1) + rng.integers(0, 8000, (60, 1, 2))
    rows = [(u // 2, u % 2, i + 1, *(int(abs(v) % 8000) for v in steps[u, i])) for u in range(60) for i in range(20)]
    path = str(tmp_path_factory.mktemp("runs") / "t")
    spark.createDataFrame(rows, "uid long, tid long, pos int, x long, y long").write.parquet(path)
    return spark.read.parquet(path)


def _rows(df, *cols):
    return sorted(tuple(None if v is None else round(v, 9) if isinstance(v, float) else v for v in r) for r in df.select(*cols).collect())


def test_forests_of_several_runs_are_those_of_each_alone(spark, trips):
    counts = cutter(spark)(forest.build(trips, HR, 3), 0)
    cols = [*forest.KEY, "cnt", "eps", "noisy", "theta", "sharp", "kept"]
    runs = [prune.Run(0, 0, (1, 2, 3), 3, 40.0), prune.Run(1, 0, (3,), 2, 9.0, "fixed", 0.5)]
    got = prune.noisy_forests({0: counts}, HR, runs, 7, cut=cutter(spark))
    for r in runs:
        alone = prune.noisy_forest(counts, HR, r.keep, r.k, r.eps, r.rule, r.theta, r.delta, seed=7, cut=cutter(spark))
        assert _rows(got.where(f"run = {r.run}"), *cols) == _rows(alone, *cols)


def test_flat_from_columns_is_that_of_the_model(spark, trips):
    nodes = forest.build(trips, HR, 3).where("level > 0").withColumnRenamed("weight", "value")
    nodes = cutter(spark)(nodes, 0)
    for some in (nodes, nodes.where("start = 0")):
        a, b = sampler.compile_model(some, HR, 3).flat, sampler.compile_flat(some, HR, 3)
        assert a.__dict__.keys() == b.__dict__.keys()
        for name, v in a.__dict__.items():
            if name == "starts":
                assert v.keys() == b.starts.keys() and all(np.array_equal(x, y) for g in v for x, y in zip(v[g], b.starts[g]))
            elif isinstance(v, np.ndarray):
                assert np.array_equal(v, getattr(b, name)), name
            else:
                assert v == getattr(b, name), name


def test_models_and_sets_in_shared_stages_measure_as_each_alone(spark, trips):
    models = {"np": Config(HR, seed=1, privacy="none", k=2, model="full"), "p": Config(HR, eps=60.0, seed=1, k_max=3)}
    assert learn_runs(trips, {"a": Config(HR)}, None, None) is None  # a release draws its own noise
    patterns = ((1, 5), (2, 1000))
    got = workloads.compared(trips, models, {k: (k, c) for k, c in models.items()}, HR, 1000, patterns, 40)
    work = cutter(spark)
    of = workloads.truth(trips, HR, 1000, work, patterns)
    for name, c in models.items():
        alone = learn(trips, c, work)
        want = workloads.measured(spark, sampler.compile_model(alone.tree, HR, alone.k), c, 40, of, name, work, work)
        cols = ["run", "metric", "m", "p", "value"]
        assert _rows(got.where(f"run = '{name}'"), *cols) == _rows(want, *cols)
