"""Worked examples, invariants and oracles of the trajectory engine."""

import math

import numpy as np
import pytest
from helpers import duck_rows, rows_of
from pyspark.sql import functions as F

from trajsyn.functions import grid, privacy
from trajsyn.functions.grid import Hierarchy
from trajsyn.operators import consistency, forest, mapping, metrics, prune, sampler, select
from trajsyn.oracles import ORACLE_SQL
from trajsyn.plans import checks
from trajsyn.plans.synthesise import Config, learn, synthesise
from trajsyn.plans.workloads import EVENTS
from trajsyn.queries import QUERIES
from trajsyn.sources import fixtures as fx

SMALL = Hierarchy(1, 4, 32)


def test_fixture_checksums(spark, sf):
    e = fx.traj_events(spark, sf).agg(F.count("*"), F.sum(F.col("x") * F.col("pos")), F.sum(F.col("y") * F.col("pos"))).first()
    assert tuple(e) == (10000, 2562839862, 2544404512)
    o = fx.traj_orders(spark, sf).agg(F.count("*"), F.sum(F.col("x") * F.col("pos")), F.sum(F.col("y") * F.col("pos"))).first()
    assert tuple(o) == (60000, 141025777741, 137050324493)


def test_example_mapping_has_fifteen_anchors_in_three_segments(spark):
    m = mapping.map_trajectories(fx.example_walk(spark), SMALL, downshift="after_third")
    got = [(r.cx, r.cy, r.rs, r.seg) for r in mapping.segments(m, SMALL).orderBy("seg", "i").collect()]
    want = [(3, 0, 2, 1), (4, 0, 2, 1), (4, 1, 2, 1), (5, 1, 2, 1)]
    want += [(2, 0, 3, 2), (3, 0, 3, 2), (4, 0, 3, 2), (5, 0, 3, 2), (6, 1, 3, 2), (6, 1, 3, 2), (6, 1, 3, 2)]
    want += [(13, 3, 2, 3), (13, 4, 2, 3), (13, 5, 2, 3), (14, 6, 2, 3)]
    assert got == want


def test_example_tree_nodes(spark):
    m = mapping.map_trajectories(fx.example_walk(spark), SMALL, downshift="after_third")
    f = forest.count(mapping.segments(m, SMALL), 3, "count")
    cell = lambda x, y: x * grid.CELL + y
    got = {(r.start, r.first, r.moves, r.tail): r.cnt for r in f.where("rs = 2").collect()}
    assert got[0, cell(4, 1), 0, -1] == 1
    assert got[0, cell(4, 1), 6, -1] == 1  # one step east
    assert got[0, cell(4, 1), 6, 3] == 1  # then to grid 3
    assert got[0, cell(14, 6), 0, 0] == 1  # a stop
    assert got[1, cell(3, 0), 0, -1] == 1 and got[2, cell(13, 3), 0, -1] == 1


def test_kernel_equals_fold(spark, sf):
    t = fx.traj_events(spark, sf)
    a, b = (mapping.map_trajectories(t, EVENTS, engine=e) for e in ("fold", "kernel"))
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_level_weights_of_an_individual_are_at_most_one(spark, sf):
    f = forest.build(fx.traj_events(spark, sf).where("uid = 3"), EVENTS, 4)
    for r in f.groupBy("level").agg(F.sum("weight").alias("w")).collect():
        assert r.w <= 1 + 1e-9


def test_budgets_sum_and_ledger():
    for kind in ("geometric", "uniform"):
        assert math.isclose(sum(privacy.level_budget(0.9, 5, kind)), 0.9)
    led = privacy.Ledger(1.0)
    led.spend("selection", 0.1)
    led.spend("counts", 0.95, level=0)
    with pytest.raises(ValueError):
        led.check()


def test_selection_equals_subset_search():
    counts = {1: 40.0, 2: 900.0, 3: 2000.0, 4: 300.0, 5: 10.0, 6: -3.0}
    for eps in (0.3, 1.0, 4.0):
        for k in (2, 3, 5):
            assert select.best_subset(counts, EVENTS, eps, k) == select.best_subset_by_search(counts, EVENTS, eps, k)


def test_selection_is_monotone():
    counts = {1: 40.0, 2: 900.0, 3: 2000.0, 4: 300.0, 5: 100.0, 6: 30.0}
    for eps in (0.3, 1.0, 4.0):
        for k in range(2, 8):
            assert select.best_subset(counts, EVENTS, eps, k + 1) <= select.best_subset(counts, EVENTS, eps, k)
            assert select.best_subset(counts, EVENTS, eps, k) <= select.best_subset(counts, EVENTS, 2 * eps, k)


def test_least_squares_equals_dense_solve(spark):
    hr = Hierarchy(16, 1, 32)
    rng = np.random.default_rng(0)
    rows = [(1, 0, 0, -1, 0, -1, 1.0, 50.0, True)]
    for c in (0, 1, grid.CELL):
        rows.append((1, 1, 0, c, 0, -1, 0.7, float(rng.normal(15, 5)), c != 1))
        if c != 1:
            rows += [(1, 2, 0, c, m, -1, 0.9, float(rng.normal(4, 3)), False) for m in (5, 6, 8)]
    df = spark.createDataFrame(rows, "rs int, level int, start int, first long, moves long, tail int, eps double, noisy double, kept boolean")
    got = {(r.level, r.first, r.moves): r.fitted for r in consistency.fit(df, 2).collect()}
    key = lambda r: (r[1], r[3], r[4])
    up = {0: None, 1: (0, -1, 0)}
    nodes = [(key(r), up.get(r[1], (1, r[3], 0)), r[7], 2 / r[6] ** 2) for r in rows]
    want = consistency.solve_dense(nodes)
    assert all(abs(got[k] - want[k]) < 1e-6 for k in want)
    p = consistency.to_probabilities(consistency.fit(df, 2), 2).collect()
    assert all(r.value >= 0 for r in p)
    root = [r.value for r in p if r.level == 0][0]
    assert math.isclose(sum(r.value for r in p if r.level == 1), root, rel_tol=1e-9)
    assert hr.cells(1) == 2


def test_divergence_bounds(spark):
    a = spark.createDataFrame([(1, 0.5), (2, 0.5)], "bucket int, p double")
    b = spark.createDataFrame([(3, 1.0)], "bucket int, p double")
    assert metrics.jsd(a, a, ["bucket"]).first()[0] == 0
    assert math.isclose(metrics.jsd(a, b, ["bucket"]).first()[0], math.log(2))


def test_laplace_moments(spark):
    n = spark.range(20000).select(privacy.laplace(["id"], 3.0, 1).alias("n")).agg(F.avg("n"), F.avg(F.abs("n"))).first()
    assert abs(n[0]) < 0.15 and abs(n[1] - 3) < 0.15


def test_pruning_lowers_error_on_average(spark, sf):
    f = forest.build(fx.traj_events(spark, sf), EVENTS, 2, keep=(4, 5)).cache()
    diff = 0.0
    for seed in range(3):
        e = {}
        for rule in ("adaptive", "none"):
            noisy = prune.noisy_forest(f, EVENTS, (4, 5), 2, 0.5, rule, seed=seed, renoise=False)
            e[rule] = prune.tree_error(noisy, f).agg(F.sum("error")).first()[0]
        diff += e["none"] - e["adaptive"]
    assert diff > 0


def test_direction_weights():
    assert sampler.direction_weights([6, 6, 4, 5], 1.2, None)[5] == pytest.approx(1.44)
    assert sampler.direction_weights([6, 6, 4], 1.2, 0) == [1.0] * 9
    assert sampler.direction_weights([5, 5, 5], 1.2, 4)[4] == 1.0


def test_synthetic_steps_are_legal_and_seeded(spark, sf):
    got = learn(fx.traj_events(spark, sf), Config(EVENTS, privacy="none", model="full", k=3, l_max=20))
    model = sampler.compile_model(got.tree, EVENTS, got.k)
    a, b = (sampler.sample(spark, model, 60, 20, 4, partitions=p) for p in (1, 5))
    assert rows_of(a) == rows_of(b)
    trips = {}
    for r in a.orderBy("sid", "pos").collect():
        trips.setdefault(r.sid, []).append(r)
    for t in trips.values():
        for p, q in zip(t, t[1:]):
            if p.rs == q.rs:
                assert abs(p.cx - q.cx) <= 1 and abs(p.cy - q.cy) <= 1
            elif q.rs > p.rs:
                assert (p.cx >> (q.rs - p.rs), p.cy >> (q.rs - p.rs)) == (q.cx, q.cy)
            else:
                assert (q.cx >> (p.rs - q.rs), q.cy >> (p.rs - q.rs)) == (p.cx, p.cy)


def test_private_run_spends_its_budget(spark, sf):
    syn, got = synthesise(fx.traj_events(spark, sf), Config(EVENTS, eps=16.0, l_max=20, seed=0), 50)
    assert math.isclose(got.ledger.total(), 16.0, rel_tol=1e-9)
    assert syn.where("x < 0 or y < 0 or x >= 64000 or y >= 64000").isEmpty()


def test_hull_equals_all_pairs(spark, sf):
    t = fx.traj_events(spark, sf)
    assert rows_of(metrics.diameter(t).drop("d")) == rows_of(metrics.diameter_by_hull(t).drop("d"))


def test_counting_path_stays_in_the_jvm(spark, sf):
    f = forest.build(fx.traj_events(spark, sf), EVENTS, 3)
    assert checks.python_nodes(f) == []
    assert any("event_type" not in s and "value" in s for s in checks.read_schemas(f))


@pytest.mark.parametrize("name", ["q_mapped_tokens", "q_mapped_subset", "q_gram_counts", "q_switch_probs", "q_select_eps4", "q_pruned_adaptive", "q_pruned_ngram", "q_probabilities", "q_jsd_trip", "q_top_patterns", "q_resample", "q_markov_backoff"])
def test_oracle(spark, sf, duck, name):
    assert rows_of(QUERIES[name](spark, sf)) == duck_rows(duck, ORACLE_SQL[name])


def test_model_ablation_runs_every_configuration(spark, sf, monkeypatch):
    from trajsyn.plans import workloads as wl

    seen = {}

    def record(traj, configs, hr, trip_side, patterns, n=None):
        seen.update({name: (c, patterns) for name, c in configs.items()})
        return spark.createDataFrame([], wl.TABLE)

    monkeypatch.setattr(wl, "run_configs", record)
    wl.w6_model_ablation(spark, sf)
    assert len(seen) == 2 * (1 + 3 * len(wl.EPSILONS)) and {0.1, 0.3, 0.5, 1.0, 2.0} <= set(wl.EPSILONS)
    for name, (c, patterns) in seen.items():
        assert patterns == ((4, 1000), (5, 10000))
        if "/full/" in name:
            assert (c.model, c.privacy, c.k) == ("full", "laplace", "auto") and name.endswith(f"/{c.eps:g}")


def test_sampled_counts_draw_symbols(spark, sf):
    from trajsyn.queries import K, tokens

    tok = tokens()(spark, sf).cache()
    every = {tuple(r[c] for c in forest.KEY): r.cnt for r in forest.count(tok, K, "count").collect()}
    size = [r.n for r in tok.groupBy("uid").agg((F.count(F.lit(1)) + F.count_if(F.col("i") == 1)).alias("n")).collect()]
    a, b = ({tuple(r[c] for c in forest.KEY): (r.cnt, r.weight) for r in forest.count(t, K, "sample:20").collect()} for t in (tok, tok.repartition(7)))
    assert a == b and max(size) > 20
    assert sum(n for key, (n, _) in a.items() if key[1] == 1) == sum(min(20, n) for n in size)
    assert all(w == n and n <= every[key] for key, (n, w) in a.items())


def test_pruning_ablation_runs_on_both_tables(spark, sf, monkeypatch):
    from trajsyn.plans import workloads as wl

    seen = []
    monkeypatch.setattr(wl, "run_configs", lambda traj, configs, *how: seen.extend(configs) or spark.createDataFrame([], wl.TABLE))
    wl.w7_pruning_ablation(spark, sf)
    assert sorted(seen) == sorted(f"{t}/{m}" for t in ("events", "orders") for m in ("selected", "fixed", "ngram"))
