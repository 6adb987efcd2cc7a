"""What a release must not show: a predictable seed, a secret in a plan, true counts left behind."""

import os

import pytest
from pyspark.sql import functions as F

from trajsyn.functions import privacy
from trajsyn.functions.grid import CELL, Hierarchy
from trajsyn.operators import forest, prune, sampler
from trajsyn.plans import workloads
from trajsyn.plans.synthesise import Config, cutter, synthesise
from trajsyn.sources import fixtures as fx


def test_default_noise_is_secret_and_differs(spark):
    df = spark.range(20)
    a, b = (df.withColumn("z", privacy.laplace(["id"], 1.0, Config(workloads.EVENTS).seed)) for _ in range(2))
    assert [r.z for r in a.collect()] != [r.z for r in b.collect()]
    assert [r.z for r in a.collect()] == [r.z for r in a.collect()]
    text = a._sc._jvm.PythonSQLUtils.explainString(a._jdf.queryExecution(), "extended") + a._jdf.queryExecution().toString()
    assert "secret-" not in text and "keyed" not in text


def test_release_leaves_no_true_counts(spark, sf, monkeypatch):
    from trajsyn.plans import synthesise as module

    made, real = [], module.cutter

    def watched(s):
        made.append(real(s))
        return made[-1]

    monkeypatch.setattr(module, "cutter", watched)
    syn, got = synthesise(fx.traj_events(spark, sf), Config(workloads.EVENTS, eps=8.0, l_max=12), 40)
    assert syn.select("uid").distinct().count() > 30
    assert got.noisy is None and "cnt" not in got.tree.columns and got.tree.count() > 0
    work, release = made
    assert not os.path.exists(work.folder.removeprefix("file:")) and os.path.exists(release.folder.removeprefix("file:"))


def test_cut_starts_fall_back_to_first_level_cells():
    import pandas as pd

    hr = Hierarchy(10, 2, 40)
    rows = [(1, 1, 1, -1, 0, -1, 3.0), (1, 1, 0, 1 * CELL + 1, 0, -1, 5.0), (1, 2, 0, 1 * CELL + 1, 6, -1, 5.0)]
    nodes = pd.DataFrame(rows, columns=["rs", "level", "start", "first", "moves", "tail", "value"])
    model = sampler.Model(nodes, hr, 3, "value")
    import numpy as np

    trip = model.walk(np.random.default_rng(1), 2, 1.2, 0, "weighted", "uniform")
    assert trip == [(1, 1, 1), (1, 2, 1)]


@pytest.mark.parametrize("k", [2, 3])
def test_justified_is_judged_without_slack(spark, sf, k):
    hr = workloads.EVENTS
    counts = forest.build(fx.traj_events(spark, sf), hr, k, keep=(4, 5))
    cut = cutter(spark)
    noisy = cut(prune.noisy_forest(counts, hr, (4, 5), k, 8.0, seed=3, cut=cut), 99)
    budget = privacy.level_budget(8.0, k)
    limits = {(rs, lv, kind): t for rs, lv, kind, t in privacy.theta_rows({rs: hr.cells(rs) ** 2 for rs in (4, 5)}, k, budget, hr.m)}
    want = {}
    for r in noisy.where("not kept and tail < 0 and level > 0").collect():
        if r.level < k:
            kind = "start" if r.start and r["first"] < 0 else "cell"
            t = limits[r.rs, r.level, kind]
            assert abs(r.theta - (t - 2.302585092994046 / budget[r.level])) < 1e-9
            want.setdefault(r.level, []).append(r.cnt < t)
    got = {r.level: (r.pruned, r.justified) for r in prune.prune_precision(noisy).collect()}
    assert got.keys() == want.keys()
    for lv, v in want.items():
        assert got[lv][0] == len(v) and abs(got[lv][1] - sum(v) / len(v)) < 1e-9
    assert noisy.where(F.col("sharp") < F.col("theta")).count() == 0
