"""Parts that no SQL row covers: anchor systems, refinement, places, sinks, table functions, sessions, gains."""

import datetime as dt
import math
from collections import Counter

import numpy as np
import pandas as pd
import pytest
from helpers import rows_of
from pyspark.sql import functions as F

from trajsyn.functions import grid, sqlfuncs
from trajsyn.functions.grid import CELL, Hierarchy
from trajsyn.operators import forest, metrics, sampler, select
from trajsyn.plans import workloads
from trajsyn.plans.synthesise import Config
from trajsyn.sources import fixtures as fx
from trajsyn.sources import tables
from trajsyn.streaming import ingest


def test_full_set_covers_the_longest_step():
    hr = Hierarchy.from_speeds(10, 75, 800)
    assert (hr.m, hr.side(hr.m)) == (4, 80)
    assert grid.validate(hr, 79) and not grid.validate(hr, 80)
    assert Hierarchy.from_speeds(10, 10, 800).m == 1


def test_wishes_for_nested_anchors(spark):
    fine = [(1, 4 * i + j, 5.0 + 10 * i, 5.0 + 10 * j, 2 * (i // 2) + j // 2) for i in range(4) for j in range(4)]
    wide = [(2, 2 * i + j, 10.0 + 20 * i, 10.0 + 20 * j, None) for i in range(2) for j in range(2)]
    pairs = [(rs, a, b) for rs, step in ((1, 10), (2, 20)) for r, a, x, y, _ in fine + wide for q, b, u, v, _ in fine + wide if r == q == rs and abs(x - u) + abs(y - v) == step]
    anchors = spark.createDataFrame(fine + wide, "rs int, anchor int, ax double, ay double, parent int")
    got = {r.rs: r for r in grid.desiderata(anchors, spark.createDataFrame(pairs, "rs int, anchor int, other int")).collect()}
    assert (got[1].most_neighbours, got[1].most_children, got[1].mean_gap) == (4, None, 10.0)
    assert (got[2].most_neighbours, got[2].most_children, got[2].mean_gap, got[2].growth) == (2, 4, 20.0, 2.0)


def test_anchors_by_cells_equal_a_scan(spark):
    points = spark.range(300).select("id", ((F.col("id") * 37) % 101).cast("double").alias("x"), ((F.col("id") * 53) % 97).cast("double").alias("y"))
    anchors = spark.createDataFrame([(9 * i + j, 13.0 * i, 13.0 * j) for i in range(9) for j in range(9)], "anchor int, ax double, ay double")
    assert rows_of(grid.nearest_by_cells(points, anchors, "id", 13.0)) == rows_of(grid.nearest(points, anchors, "id"))


def _model(hr, rows=()):
    return sampler.Model(pd.DataFrame(list(rows), columns=["rs", "level", "start", "first", "moves", "tail", "value"]), hr, 3, "value")


def test_even_refinement_stays_in_the_cell_and_the_world():
    model, rng = _model(Hierarchy(10, 3, 50)), np.random.default_rng(3)
    seen = Counter(model._refine(rng, 0, 0, 3, 1, "uniform") for _ in range(3200))
    assert set(seen) == {(i, j) for i in range(4) for j in range(4)} and max(seen.values()) < 290 and min(seen.values()) > 120
    assert {model._refine(rng, 1, 1, 3, 1, "uniform") for _ in range(20)} == {(4, 4)}


def test_weighted_refinement_follows_segment_starts():
    model, rng = _model(Hierarchy(10, 2, 40), [(1, 2, 2, 1 * CELL + 0, 0, -1, 3.0), (1, 2, 2, 0, 0, -1, 1.0)]), np.random.default_rng(4)
    seen = Counter(model._refine(rng, 0, 0, 2, 1, "weighted") for _ in range(2000))
    assert set(seen) == {(1, 0), (0, 0)} and abs(seen[1, 0] / 2000 - 0.75) < 0.05


def test_tokens_become_points_in_their_cells(spark):
    hr = Hierarchy(10, 3, 75)
    tokens = spark.createDataFrame([(7, 1, 1, 2, 3), (7, 2, 1, 3, 3), (7, 3, 2, 1, 1), (7, 4, 2, 2, 1), (8, 1, 3, 1, 1)], sampler.TOKENS)
    mid = {(r.uid, r.pos): (r.x, r.y) for r in sampler.to_points(tokens, hr).collect()}
    assert mid == {(7, 1): (25, 35), (7, 2): (35, 35), (7, 3): (50, 30), (8, 1): (60, 60)}
    a, b, c = (rows_of(sampler.to_points(t, hr, "uniform", seed)) for t, seed in ((tokens, 1), (tokens.repartition(3), 1), (tokens, 2)))
    assert a == b != c
    spots = {(r.uid, r.pos): (r.x, r.y) for r in sampler.to_points(tokens, hr, "uniform", 1).collect()}
    assert 20 <= spots[7, 1][0] < 30 and 30 <= spots[7, 1][1] < 40 and 40 <= spots[8, 1][0] < 75


def test_window_from_a_public_mean_length():
    assert Config(workloads.EVENTS, window="auto", mean_length=20.03).window == 5
    with pytest.raises(ValueError):
        Config(workloads.EVENTS, window="auto")


def test_gains(spark):
    a = spark.createDataFrame([("a", "e_trip", 0, 0, 0.1), ("a", "f1", 4, 10, 0.6), ("a", "f1", 5, 10, 0.6)], workloads.TABLE)
    b = spark.createDataFrame([("b", "e_trip", 0, 0, 0.4), ("b", "f1", 4, 10, 0.3), ("b", "f1", 5, 10, 0.0)], workloads.TABLE)
    got = {(r.metric, r.m): r.gain for r in workloads.gain(a, b).collect()}
    assert got["e_trip", 0] == pytest.approx(0.75) and got["f1", 4] == pytest.approx(1.0) and got["f1", 5] is None


def test_sinks_and_sources(spark, sf, tmp_path):
    f = forest.build(fx.traj_events(spark, sf).where("uid < 20"), workloads.EVENTS, 2)
    tables.write_forest(f, str(tmp_path / "forest"))
    assert rows_of(spark.read.parquet(str(tmp_path / "forest")).select(f.columns)) == rows_of(f)
    points = spark.createDataFrame([(1, 0, 1, 5, 6), (1, 0, 2, None, 6), (None, 0, 1, 3, 3)], tables.POINTS)
    for kind in ("parquet", "csv", "json", "orc"):
        tables.write_synthetic(points, str(tmp_path / kind), kind)
        good, bad = tables.read_points(spark, str(tmp_path / kind), kind)
        assert (good.count(), bad.count()) == (1, 2)
    names = tables.register_all(spark, sf)
    assert all(spark.table(n).limit(1).count() == 1 for n in names)


def test_table_functions(spark, sf):
    model = sampler.compile_model(forest.build(fx.traj_events(spark, sf), workloads.EVENTS, 3), workloads.EVENTS, 3, "weight")
    sqlfuncs.register(spark, model, 8)
    path = [(r.i, r.cx, r.cy) for r in spark.sql("SELECT * FROM crossed_cells(5, 5, 35, 15, 10)").orderBy("i").collect()]
    assert path == [(1, 0, 0), (2, 1, 0), (3, 2, 1), (4, 3, 1)]
    kids = {(r.move, r.target, r.cx, r.cy) for r in spark.sql("SELECT * FROM tree_children(1, 0, 0, 4, 3)").collect()}
    assert kids == {(5, 1, 0, 0), (6, 1, 1, 0), (8, 1, 0, 1), (9, 1, 1, 1), (0, 0, -1, -1), (0, 2, -1, -1), (0, 3, -1, -1)}
    got = spark.sql("SELECT jsd_of(p, q) AS d FROM VALUES (0.5D, 0.0D), (0.5D, 0.0D), (0.0D, 1.0D) AS t(p, q)").first().d
    assert math.isclose(got, math.log(2))
    a = rows_of(spark.sql("SELECT * FROM sample_trajectories(6, 3, 1.2D, 6)"))
    assert a == rows_of(sampler.sample(spark, model, 6, 8, 3))


def test_streamed_sessions_equal_a_batch(spark, tmp_path):
    base, path = dt.datetime(2024, 1, 1), str(tmp_path / "in")
    rows = [(u, base + dt.timedelta(hours=h), 10 * u, 5 * h) for u in (1, 2) for h in (0, 1, 2, 30, 31)]
    spark.createDataFrame(rows, ingest.POINT).write.parquet(path)
    q = ingest.trips(ingest.read_points(spark, path)).writeStream.outputMode("complete").format("memory").queryName("sessions").start()
    q.processAllAvailable()
    q.stop()
    batch = ingest.trips(spark.read.schema(ingest.POINT).parquet(path))
    assert rows_of(spark.table("sessions")) == rows_of(batch)
    assert sorted(r.points for r in batch.collect()) == [2, 2, 3, 3]


@pytest.mark.parametrize("eps", [1.0, 4.0, 16.0])
def test_selection_policies_equal_a_search(eps):
    counts, hr, eps_r = {1: 40.0, 2: 900.0, 3: 2000.0, 4: 300.0, 5: 100.0, 6: -3.0}, workloads.EVENTS, 0.9 * eps
    top = select.coarsest(counts, 0.1 * eps)
    pool = {rs: c for rs, c in counts.items() if rs <= top}
    best = {k: select.best_subset_by_search(pool, hr, eps_r, k) for k in range(2, 9)}

    def error(k):
        return sum(select.variance(hr, rs, eps_r, k) if rs in best[k] else select.bias(max(c, 0.0), k) for rs, c in counts.items())

    k = min(best, key=lambda h: (error(h), h))
    assert select.choose(counts, hr, eps, policy="global_error", force_coarsest=False) == select.Choice(tuple(sorted(best[k] or {top})), k)
    k = max((h for h in best if best[h]), default=2)
    assert select.choose(counts, hr, eps, force_coarsest=False) == select.Choice(tuple(sorted(best[k] or {top})), k)
    keep, k = set(pool), 8
    while k >= 2 and (new := select.best_subset_by_search({rs: pool[rs] for rs in keep}, hr, eps_r, k)):
        keep, k = new, k - 1
    assert select.choose(counts, hr, eps, policy="printed", force_coarsest=False) == select.Choice(tuple(sorted(keep)), max(k, 2))


def test_steps_that_leave_a_grid_line_backwards_do_not_touch_its_cell(spark):
    trips = {1: [(16000, 4000), (10000, 4000)], 2: [(4000, 16000), (4000, 9000)], 3: [(8000, 8000), (1000, 15000)], 4: [(8000, 4000), (17000, 4000)]}
    rows = [(u, 0, i + 1, x, y) for u, pts in trips.items() for i, (x, y) in enumerate(pts)]
    got = metrics.crossed_cells(spark.createDataFrame(rows, "uid long, tid long, pos int, x long, y long"), 8000).orderBy("uid", "i").collect()
    cells = {u: [(r.cx, r.cy) for r in got if r.uid == u] for u in trips}
    assert cells == {1: [(1, 0)], 2: [(0, 1)], 3: [(0, 1)], 4: [(1, 0), (2, 0)]}
    top = {r.pattern: r.cnt for r in metrics.top_patterns(metrics.crossed_cells(spark.createDataFrame(rows, "uid long, tid long, pos int, x long, y long"), 8000), 10).collect()}
    assert top == {"1_0 2_0": 1}


def test_patterns_of_points_on_grid_lines_equal_sql(spark, tmp_path):
    import duckdb

    from trajsyn import oracles

    rows = [(u, 0, i + 1, (i * 8000 * (u % 3 - 1)) % 64000, ((u + i) % 8) * 8000) for u in range(12) for i in range(9)]
    spark.createDataFrame(rows, "uid long, tid long, pos int, x long, y long").write.parquet(str(tmp_path / "t"))
    traj = spark.read.parquet(str(tmp_path / "t"))
    sql = oracles.with_(oracles._crossed(8000), oracles._patterns(200), final="SELECT pattern, cnt FROM tp")
    con = duckdb.connect()
    con.execute(f"create view traj as select * from '{tmp_path}/t/*.parquet'")
    got = [tuple(r) for r in metrics.top_patterns(metrics.crossed_cells(traj, 8000), 200).collect()]
    assert sorted(got) == sorted(con.execute(sql).fetchall())


def test_points_of_one_second_stay_in_one_session(spark):
    from trajsyn.operators import resample

    rows = [(u, t, c) for u in range(3) for t in (0, 100, 43_300, 43_301, 90_000) for c in range(30)]
    for part in (1, 5):
        df = spark.createDataFrame(rows, "uid long, t long, c int").orderBy(F.xxhash64("uid", "t", "c", F.lit(part))).repartition(part)
        got = resample.split_trips(df, "gap", 43_200).groupBy("uid", "tid").agg(F.count(F.lit(1)).alias("n"), F.min("t").alias("start")).collect()
        assert {tuple(r) for r in got} == {(u, *x) for u in range(3) for x in ((0, 120, 0), (1, 30, 90_000))}
