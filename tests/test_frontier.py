"""Sampling by joins follows the law of sampling by walks."""

from collections import Counter

import pandas as pd
import pytest
from helpers import rows_of

from trajsyn.functions.grid import CELL, Hierarchy
from trajsyn.operators import forest, sampler
from trajsyn.plans.synthesise import Config, cutter, synthesise
from trajsyn.plans.workloads import EVENTS
from trajsyn.sources import fixtures as fx


def shares(tokens):
    """Shares of first cells by quadrant, and of what follows a token: a move, another grid, or the end."""
    trips = {}
    for r in tokens.orderBy("sid", "pos").collect():
        trips.setdefault(r.sid, []).append(r)
    out, n = Counter(), len(trips)
    for t in trips.values():
        out["first", t[0].rs, t[0].cx >> max(0, 5 - t[0].rs), t[0].cy >> max(0, 5 - t[0].rs)] += 1 / n
        out["length", len(t)] += 1 / n
        for p, q in zip(t, t[1:]):
            same = p.rs == q.rs
            out["step", q.pos, (q.cx - p.cx, q.cy - p.cy) if same else ("to", q.rs)] += 1 / n
            if q.rs < p.rs:
                assert (q.cx >> (p.rs - q.rs), q.cy >> (p.rs - q.rs)) == (p.cx, p.cy)
                out["into", p.rs - q.rs, (q.cx & 1, q.cy & 1)] += 1 / n
            elif not same:
                assert (p.cx >> (q.rs - p.rs), p.cy >> (q.rs - p.rs)) == (q.cx, q.cy)
    return out


@pytest.mark.parametrize("refine,fallback,window", [("weighted", "uniform", 6), ("uniform", "stop", None)])
def test_frontier_has_the_law_of_walks(spark, sf, refine, fallback, window):
    cut = cutter(spark)
    f = cut(forest.build(fx.traj_events(spark, sf), EVENTS, 3), 0)
    how = {"alpha": 1.6, "window": window, "refine": refine, "fallback": fallback}
    model = sampler.compile_model(f, EVENTS, 3, "weight")
    a = shares(sampler.sample(spark, model, 4000, 6, 5, **how))
    b = shares(sampler.sample_frontier(f, EVENTS, 3, 4000, 6, 5, "weight", cut=cut, **how))
    far = {key: (a[key], b[key]) for key in {*a, *b} if abs(a[key] - b[key]) > 5 * (max(a[key], b[key]) / 2000) ** 0.5}
    assert not far


def test_frontier_uses_long_contexts_and_directions(spark):
    """From cell 1 the longest context leads on east only; without it the shorter one would lead west too."""
    hr, at = Hierarchy(10, 2, 80), lambda x: x * CELL + 3
    rows = [(1, 1, 1, -1, 0, -1, 1.0), (1, 2, 1, at(1), 0, -1, 1.0), (1, 3, 1, at(1), 6, -1, 1.0)]
    rows += [(1, 2, 0, at(x), m, -1, 1.0) for x in range(8) for m in (4, 6)]
    nodes = pd.DataFrame(rows, columns=["rs", "level", "start", "first", "moves", "tail", "value"])
    f = spark.createDataFrame(nodes, "rs int, level int, start int, first long, moves long, tail int, value double")
    got = sampler.sample_frontier(f, hr, 3, 400, 3, alpha=3.0, window=6, cut=cutter(spark))
    trips = {}
    for r in got.orderBy("sid", "pos").collect():
        trips.setdefault(r.sid, []).append(r.cx)
    assert all(t[:2] == [1, 2] for t in trips.values())
    east = sum(t[2] == 3 for t in trips.values()) / len(trips)
    assert abs(east - 0.75) < 0.09  # the direction east has been used once: 3 against 1
    assert rows_of(got) == rows_of(sampler.sample_frontier(f, hr, 3, 400, 3, alpha=3.0, window=6, cut=cutter(spark)))


def test_frontier_without_starts_or_nodes(spark):
    schema = "rs int, level int, start int, first long, moves long, tail int, value double"
    hr = Hierarchy(10, 2, 80)
    assert sampler.sample_frontier(spark.createDataFrame([], schema), hr, 3, 10, 4, cut=cutter(spark)).count() == 0
    lone = spark.createDataFrame([(1, 1, 0, 5 * CELL + 2, 0, -1, 2.0)], schema)
    assert sampler.sample_frontier(lone, hr, 3, 10, 1, cut=cutter(spark)).select("cx", "cy").distinct().collect() == [(5, 2)]


def test_large_trees_are_sampled_by_joins(spark, sf, monkeypatch):
    monkeypatch.setattr(sampler, "MAX_NODES", 10)
    syn, _ = synthesise(fx.traj_events(spark, sf), Config(EVENTS, privacy="none", model="full", k=2, l_max=3, seed=1), 30)
    assert syn.select("uid").distinct().count() == 30
    assert syn.where("x < 0 or y < 0 or x >= 64000 or y >= 64000").isEmpty()
