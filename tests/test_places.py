"""Grams counted level by level from places are those of the forests."""

from __future__ import annotations

import numpy as np
import pytest

from trajsyn.functions.grid import Hierarchy
from trajsyn.operators import forest, places
from trajsyn.plans.synthesise import Config, cutter, learn, learn_runs

HR = Hierarchy(1000, 4, 8000)


@pytest.fixture(scope="module")
def trips(spark, tmp_path_factory):
    rng = np.random.default_rng(3)
    rows = []
    for u in range(40):
        n = int(rng.integers(1, 25))
        steps = rng.normal(0, 1500, (n, 2)).cumsum(axis=0) + rng.integers(0, 8000, 2)
        rows += [(u // 3, u % 3, i + 1, *(int(abs(v) % 8000) for v in p)) for i, p in enumerate(steps)]
    path = str(tmp_path_factory.mktemp("places") / "t")
    spark.createDataFrame(rows, "uid long, tid long, pos int, x long, y long").write.parquet(path)
    return spark.read.parquet(path)


def _rows(df, *cols):
    return sorted(tuple(round(v, 9) if isinstance(v, float) else v for v in r) for r in df.select(*cols).collect())


@pytest.mark.parametrize("how", [{}, {"emit": "single"}, {"downshift": "after_third", "metric": "other"}, {"hysteresis": 1}])
def test_grams_of_places_are_those_of_the_forest(spark, trips, how, monkeypatch):
    monkeypatch.setattr(places, "MANY", 30)
    keeps = {0: (1, 2, 3, 4), 5: (3,), 7: (2, 4)}
    placed = cutter(spark)(places.of_points(trips.repartition(3), HR, keeps, 5, **how), 0)
    mapping = {k: v for k, v in how.items() if k != "emit"}
    for grp, keep in keeps.items():
        tokens = forest.segments(forest.map_trajectories(trips, HR, keep, **mapping), HR, how.get("emit", "hinge"))
        got = places.counts_up_to(placed.where(f"grp = {grp}"), 5, 4)
        assert _rows(got, *forest.KEY, "cnt") == _rows(forest.count(tokens, 4), *forest.KEY, "weight")


@pytest.mark.parametrize("few", [0, 1000])
def test_grams_of_a_level_below_some_nodes(spark, trips, few, monkeypatch):
    monkeypatch.setattr(places, "FEW", few)
    placed = cutter(spark)(places.of_points(trips, HR, {0: (1, 2, 3, 4), 1: (3, 4)}, 4), 0)
    for level in (2, 3, 4):
        up = places.level_counts(placed, 4, level - 1).where("tail < 0 and pmod(xxhash64(grp, start, first, moves), 3) = 0")
        keys = {tuple(r) for r in up.select("grp", "rs", "start", "first", "moves").collect()}
        every = forest.with_parent(places.level_counts(placed, 4, level))
        cols = ["grp", *forest.KEY, "cnt"]
        want = [r for r in _rows(every, *cols, "p_start", "p_first", "p_moves") if (*r[:2], *r[-3:]) in keys]
        assert want and _rows(places.level_counts(placed, 4, level, up), *cols) == [r[:-3] for r in want]


def test_runs_count_no_forest_as_a_whole(spark, trips, monkeypatch):
    configs = {m: Config(HR, eps=60.0, seed=1, k_max=3, model=m) for m in ("selected", "only:3")}
    want = {name: learn(trips, c, cutter(spark)) for name, c in configs.items()}
    monkeypatch.setattr(forest, "count", lambda *a: pytest.fail("all grams counted"))
    tree, heights = learn_runs(trips, configs, cutter(spark), None)
    for i, (name, one) in enumerate(want.items()):
        assert heights[name] == one.k
        assert _rows(tree.where(f"run = {i}"), *forest.KEY, "value") == _rows(one.tree, *forest.KEY, "value")
