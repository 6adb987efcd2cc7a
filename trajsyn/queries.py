"""All queries of the trajectory engine by name; each takes (spark, sf_dir)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .functions import grid, privacy, sqlfuncs
from .operators import baseline, consistency, forest, mapping, markov, metrics, prune, resample, sampler, select
from .plans import workloads as wl
from .plans.synthesise import cutter
from .sources import fixtures as fx
from .sources import tables

EV, OR = wl.EVENTS, wl.ORDERS
KEEP, K, EPS = (3, 4, 5), 3, 8.0


def _r(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.round(F.col(n), 6) for n in names})


def grid_cells(s: SparkSession, d: str) -> DataFrame:
    t = fx.traj_events(s, d)
    cells = F.array(*[F.struct(F.lit(rs).alias("rs"), grid.cell("x", EV.side(rs)).alias("cx"), grid.cell("y", EV.side(rs)).alias("cy")) for rs in EV.grids])
    return t.select(F.explode(cells).alias("c")).groupBy("c.rs", "c.cx", "c.cy").agg(F.count(F.lit(1)).alias("n"))


def nearest_anchor(s: SparkSession, d: str) -> DataFrame:
    a = fx.anchors_emb(s, d).select("anchor", F.round("ax", 9).alias("ax"), F.round("ay", 9).alias("ay"))
    return grid.nearest(fx.emb_points(s, d), a, "vec_id")


def parent_child(s: SparkSession, d: str) -> DataFrame:
    t = fx.traj_events(s, d).select(grid.cell("x", EV.v1).alias("cx"), grid.cell("y", EV.v1).alias("cy")).distinct()
    up = F.array(*[F.struct(F.lit(to).alias("rs"), grid.parent(F.col("cx"), 1, to).alias("px"), grid.parent(F.col("cy"), 1, to).alias("py")) for to in range(2, EV.m + 1)])
    p = t.select(F.explode(up).alias("u")).select("u.*").groupBy("rs", "px", "py").agg(F.count(F.lit(1)).alias("used"))
    return p.withColumn("children", F.expr("shiftleft(1L, 2 * (rs - 1))"))


def _steps(t: DataFrame) -> DataFrame:
    w = W.partitionBy("uid", "tid").orderBy("pos")
    return t.withColumns({"px": F.lag("x").over(w), "py": F.lag("y").over(w)}).where("px is not null")


def moves(s: SparkSession, d: str) -> DataFrame:
    v = EV.side(3)
    code = grid.move_code(grid.cell("px", v), grid.cell("py", v), grid.cell("x", v), grid.cell("y", v))
    return _steps(fx.traj_events(s, d)).groupBy(F.coalesce(code, F.lit(0)).alias("move")).agg(F.count(F.lit(1)).alias("n"))


def finest(metric: str, orders: bool):
    def q(s: SparkSession, d: str) -> DataFrame:
        t, hr = (fx.traj_orders(s, d), OR) if orders else (fx.traj_events(s, d), EV)
        g = grid.finest_grid(F.col("px"), F.col("py"), F.col("x"), F.col("y"), hr, None, metric)
        return _steps(t).groupBy(F.coalesce(g, F.lit(0)).alias("rs")).agg(F.count(F.lit(1)).alias("steps"))

    return q


def tokens(emit: str = "hinge", orders: bool = False, **how):
    def q(s: SparkSession, d: str) -> DataFrame:
        t, hr = (fx.traj_orders(s, d), OR) if orders else (fx.traj_events(s, d), EV)
        return wl.tokens_of(t, hr, emit, **how)

    return q


def segments(s: SparkSession, d: str) -> DataFrame:
    return tokens()(s, d).groupBy("uid", "tid", "part", "seg", "rs", "start", "tail").agg(F.count(F.lit(1)).alias("n"))


def counts(weighting: str, orders: bool = False):
    def q(s: SparkSession, d: str) -> DataFrame:
        f = forest.count(tokens(orders=orders)(s, d), K, weighting)
        return _r(f, "weight")

    return q


def switch_probs(s: SparkSession, d: str) -> DataFrame:
    return _r(forest.switch_probs(forest.count(tokens()(s, d), K), "cnt"), "p")


def move_probs(normalise: bool):
    def q(s: SparkSession, d: str) -> DataFrame:
        return _r(forest.move_probs(forest.count(tokens()(s, d), K), "cnt", normalise), "p")

    return q


def markov_model(order: int):
    def q(s: SparkSession, d: str) -> DataFrame:
        return _r(markov.fit(fx.seq_events(s, d), order), "p")

    return q


def markov_backoff(s: SparkSession, d: str) -> DataFrame:
    """Longest known contexts of all pairs of symbols, one of them unknown to the model."""
    seq = fx.seq_events(s, d)
    model = markov.fit_all(seq.where("uid % 2 = 0"), 2)
    sym = seq.select("sym").distinct()
    both = sym.select(F.col("sym").alias("a")).union(s.createDataFrame([("none",)], "a string")).crossJoin(F.broadcast(sym))
    return _r(markov.backoff(model, both.select(F.concat_ws(" ", "a", "sym").alias("ctx"))), "p")


def prefix_tree(s: SparkSession, d: str) -> DataFrame:
    return markov.prefix_tree(markov.cell_symbols(fx.traj_events(s, d), EV.side(4)), 3)


def markov_sample(s: SparkSession, d: str) -> DataFrame:
    return markov.sample(s, markov.fit(fx.seq_events(s, d), 2), 200, 50)


def sensitivity(s: SparkSession, d: str) -> DataFrame:
    t = tokens()(s, d)
    return _r(privacy.audit_sensitivity(forest.count(t, K), forest.count(t.where("uid <> 7"), K)), "change")


def laplace(s: SparkSession, d: str) -> DataFrame:
    users = fx.seq_events(s, d).select("uid").distinct()
    return _r(users.withColumn("noise", privacy.laplace(["uid"], 2.0, 7)), "noise")


def budget(kind: str):
    def q(s: SparkSession, d: str) -> DataFrame:
        return _r(privacy.budget_table(s, 0.9, 4, kind), "eps")

    return q


def tree_shape(s: SparkSession, d: str) -> DataFrame:
    return forest.shape_table(s, EV, 4)


def _roots(s: SparkSession, d: str, orders: bool) -> DataFrame:
    return forest.root_counts(forest.count(tokens(orders=orders)(s, d), 2))


def root_counts(s: SparkSession, d: str) -> DataFrame:
    return _r(select.noisy_roots(_roots(s, d, True), OR, 0.1, 5), "weight", "noisy")


def model_error(s: SparkSession, d: str) -> DataFrame:
    rows = [(r["rs"], round(r["weight"], 6)) for r in _roots(s, d, True).collect()]
    e = select.error_table(sorted(rows), OR, 0.9, 5, s)
    return e.select("rs", "k", F.round("variance", 2).alias("variance"), F.round("bias", 2).alias("bias"))


def select_eps(eps: float, policy: str = "largest_supported"):
    def q(s: SparkSession, d: str) -> DataFrame:
        noisy = {r["rs"]: r["noisy"] for r in select.noisy_roots(_roots(s, d, True), OR, 0.1 * eps, 5).collect()}
        c = select.choose(noisy, OR, eps, policy=policy)
        return s.createDataFrame([(",".join(map(str, c.keep)), c.k)], "grids string, k int")

    return q


def selection_table(s: SparkSession, d: str) -> DataFrame:
    roots = {r["rs"]: r["weight"] for r in _roots(s, d, True).collect()}
    return wl.selection_table(roots, OR, (2, 3, 4, 5, 8), (16.0, 8.0, 4.0, 2.0, 1.0, 0.5, 0.3, 0.1), s)


def theta(s: SparkSession, d: str) -> DataFrame:
    rows = privacy.theta_rows({rs: EV.cells(rs) ** 2 for rs in EV.grids}, 4, privacy.level_budget(0.9, 4), EV.m)
    return _r(s.createDataFrame(rows, "rs int, level int, kind string, theta double"), "theta")


def _noisy(s: SparkSession, d: str, rule: str, renoise: bool | str = False, k: int = 2) -> tuple[DataFrame, DataFrame]:
    f = forest.count(tokens()(s, d), k)
    return prune.noisy_forest(f, EV, KEEP, k, EPS, rule, renoise=renoise, seed=3, cut=cutter(s)), f


def pruned(rule: str, renoise: bool | str = False):
    def q(s: SparkSession, d: str) -> DataFrame:
        return _r(_noisy(s, d, rule, renoise)[0].select(*forest.KEY, "noisy", "kept"), "noisy")

    return q


def false_nodes(s: SparkSession, d: str) -> DataFrame:
    return prune.false_nodes(_noisy(s, d, "fixed")[0])


def tree_error(s: SparkSession, d: str) -> DataFrame:
    noisy, f = _noisy(s, d, "adaptive")
    return _r(prune.tree_error(noisy, f), "error")


def probabilities(s: SparkSession, d: str) -> DataFrame:
    noisy, _ = _noisy(s, d, "adaptive")
    return _r(consistency.to_probabilities(noisy, 2, column="noisy"), "prob", "value")


def direction_step(s: SparkSession, d: str) -> DataFrame:
    v = EV.side(4)
    code = grid.move_code(grid.cell("px", v), grid.cell("py", v), grid.cell("x", v), grid.cell("y", v))
    m = _steps(fx.traj_events(s, d)).select("uid", "tid", "pos", code.alias("move")).where("move is not null")
    return _r(sampler.direction_step(m, 1.2, 6), "weight")


def diameter(s: SparkSession, d: str) -> DataFrame:
    return _r(metrics.diameter(fx.traj_events(s, d)), "d")


def _halves(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    t = fx.traj_events(s, d)
    return t.where("uid % 2 = 0"), t.where("uid % 2 = 1")


def diameter_hist(s: SparkSession, d: str) -> DataFrame:
    return _r(metrics.diameter_hist(metrics.diameter(fx.traj_events(s, d)), EV.side(2)), "p")


def jsd_diameter(s: SparkSession, d: str) -> DataFrame:
    a, b = _halves(s, d)
    return _r(metrics.e_diameter(a, b, EV.side(2)), "jsd")


def trip_dist(s: SparkSession, d: str) -> DataFrame:
    t, v = fx.traj_events(s, d), 4 * EV.v1
    return _r(metrics.trip_dist(t, v, metrics.start_regions(t, v, None)), "p")


def jsd_trip(s: SparkSession, d: str) -> DataFrame:
    a, b = _halves(s, d)
    v = 4 * EV.v1
    return _r(metrics.e_trip(a, b, v, metrics.start_regions(a, v, None)), "e_trip")


def crossed(s: SparkSession, d: str) -> DataFrame:
    return metrics.crossed_cells(fx.traj_events(s, d), EV.side(3))


def top_patterns(s: SparkSession, d: str) -> DataFrame:
    return metrics.top_patterns(crossed(s, d), 200)


def f1(s: SparkSession, d: str) -> DataFrame:
    a, b = (metrics.top_patterns(metrics.crossed_cells(x, EV.side(4)), 100) for x in _halves(s, d))
    return _r(metrics.f1(a, b), "precision", "recall", "f1")


def segment_stats(s: SparkSession, d: str) -> DataFrame:
    return _r(metrics.segment_stats(tokens()(s, d)), "mean_length")


def summary(orders: bool):
    def q(s: SparkSession, d: str) -> DataFrame:
        return _r(metrics.dataset_summary(fx.traj_orders(s, d) if orders else fx.traj_events(s, d), OR if orders else EV), "mean_length")

    return q


def model_size(s: SparkSession, d: str) -> DataFrame:
    return s.createDataFrame(metrics.domain_sizes(EV, 3), "rs int, cells int, plain double, restricted double")


def turn_rate(s: SparkSession, d: str) -> DataFrame:
    return metrics.turns(fx.traj_events(s, d), EV.side(3))


def trips_by_region(s: SparkSession, d: str) -> DataFrame:
    return metrics.trip_rollup(fx.traj_orders_year(s, d), fx.individual_dim(s, d))


def cells_cube(s: SparkSession, d: str) -> DataFrame:
    return metrics.cells_cube(fx.traj_events(s, d), EV, 4)


def forest_profile(s: SparkSession, d: str) -> DataFrame:
    return forest.profile(forest.count(tokens()(s, d), K))


def _timed(s: SparkSession, d: str) -> DataFrame:
    return fx.event_points(s, d).select("uid", resample.seconds("ts").alias("t"), "x", "y")


def resampled(s: SparkSession, d: str) -> DataFrame:
    return resample.linear(_timed(s, d), 21_600)


def asof(s: SparkSession, d: str) -> DataFrame:
    p = _timed(s, d)
    asks = p.groupBy("uid").agg(F.min("t").alias("a"), F.max("t").alias("b")).select("uid", F.explode(F.expr("sequence(a - 50000, b, 500000)")).alias("t"))
    return resample.last_known(p, asks)


def session_trips(s: SparkSession, d: str) -> DataFrame:
    t = resample.split_trips(_timed(s, d), "gap", 43_200)
    return t.groupBy("uid", "tid").agg(F.count(F.lit(1)).alias("n"), F.min("t").alias("start"))


def starts(s: SparkSession, d: str) -> DataFrame:
    """Probabilities of the first grid, and of the first cell on it."""
    f = forest.count(tokens()(s, d), 2)
    heads = f.where("start = 1 and first >= 0 and moves = 0 and tail < 0")
    w = W.partitionBy("rs")
    every = W.partitionBy(F.lit(1))
    n = heads.groupBy("rs", "first").agg(F.sum("cnt").alias("cnt"))
    return _r(n.select("rs", "first", (F.sum("cnt").over(w) / F.sum("cnt").over(every)).alias("p_grid"), (F.col("cnt") / F.sum("cnt").over(w)).alias("p_cell")), "p_grid", "p_cell")


def baseline_tree(s: SparkSession, d: str) -> DataFrame:
    t = baseline.sanitise(fx.traj_events(s, d), EV, 5, l_max=20, k=2, eps=EPS, seed=3)
    return _r(t, "cnt")


def baseline_join(s: SparkSession, d: str) -> DataFrame:
    """One round of the reconstruction, on the true grams of grid 5."""
    tree = markov.prefix_tree(baseline.symbols(fx.traj_events(s, d), EV, 5, 20), 3)
    return _r(baseline.join_once(tree.where("level = 3").select("gram", "cnt"), tree, 3), "cnt")


def frontier(s: SparkSession, d: str) -> DataFrame:
    f = forest.count(tokens()(s, d), K)
    cut = cutter(s)
    return sampler.sample_frontier(cut(f, 0), EV, K, 200, 6, value="weight", cut=cut)


def sql_functions(s: SparkSession, d: str) -> DataFrame:
    """Moves on grid 3 and noise by the registered SQL functions."""
    sqlfuncs.register(s)
    fx.traj_events(s, d).createOrReplaceTempView("trajsyn_points")
    return s.sql("""SELECT move, n, round(noise, 6) AS noise FROM (SELECT move, n, keyed_laplace(1.5D, '9', CAST(move AS STRING)) AS noise FROM (SELECT move, count(*) AS n FROM (
        SELECT move_code(grid_cell(px, 8000), grid_cell(py, 8000), grid_cell(x, 8000), grid_cell(y, 8000)) AS move
        FROM (SELECT x, y, lag(x) OVER w AS px, lag(y) OVER w AS py FROM trajsyn_points WINDOW w AS (PARTITION BY uid, tid ORDER BY pos)) WHERE px IS NOT NULL)
        WHERE move IS NOT NULL GROUP BY move))""")


def children(s: SparkSession, d: str) -> DataFrame:
    """Cells of grid 2 inside the used cells of grid 4."""
    t = fx.traj_events(s, d).select(grid.cell("x", EV.side(4)).alias("cx"), grid.cell("y", EV.side(4)).alias("cy")).distinct()
    return t.select("cx", "cy", F.explode(grid.children("cx", "cy", 4, 2)).alias("c")).select("cx", "cy", F.col("c.cx").alias("x"), F.col("c.cy").alias("y"))


def latlon(s: SparkSession, d: str) -> DataFrame:
    """Places made from customer keys, filtered by a box and projected to the plane, in metres."""
    c = tables.read_table(s, d, "customer", ["c_custkey", "c_nationkey"])
    c = c.select(F.col("c_custkey").alias("uid"), (39.5 + (F.col("c_custkey") % 100) / 100.0).alias("lat"), (116.0 + F.col("c_nationkey") / 20.0).alias("lon"))
    return tables.project_latlon(c, 39.6, 116.1, 40.2, 116.9, 1.0).select("uid", "x", "y")


def prune_precision(s: SparkSession, d: str) -> DataFrame:
    return _r(prune.prune_precision(_noisy(s, d, "adaptive")[0]), "justified")


def flagship(s: SparkSession, d: str) -> DataFrame:
    """The weighted forest of the short trips, the engine's central table."""
    return counts("per_individual")(s, d)


QUERIES = {
    "q_traj_events": fx.traj_events,
    "q_traj_events_wide": lambda s, d: fx.traj_events(s, d, fx.WIDE_WORLD),
    "q_traj_orders": fx.traj_orders,
    "q_traj_orders_year": fx.traj_orders_year,
    "q_resample": resampled,
    "q_asof_position": asof,
    "q_session_trips": session_trips,
    "q_grid_cells": grid_cells,
    "q_nearest_anchor": nearest_anchor,
    "q_parent_child": parent_child,
    "q_moves": moves,
    "q_children": children,
    "q_latlon": latlon,
    "q_sql_functions": sql_functions,
    "q_finest_grid": finest("chebyshev", False),
    "q_finest_grid_orders": finest("chebyshev", True),
    "q_finest_grid_euclid": finest("euclid", False),
    "q_mapped_tokens": tokens(),
    "q_mapped_orders": tokens(orders=True),
    "q_mapped_greedy": tokens(hysteresis=1),
    "q_mapped_hysteresis4": tokens(hysteresis=4),
    "q_mapped_after_third": tokens(downshift="after_third"),
    "q_mapped_single": tokens(emit="single"),
    "q_mapped_subset": tokens(keep=(3, 4)),
    "q_segments": segments,
    "q_segment_stats": segment_stats,
    "q_gram_counts": counts("count"),
    "q_weighted_counts": counts("per_individual"),
    "q_weighted_counts_orders": counts("per_individual", True),
    "q_truncated_counts": counts("truncate:5"),
    "q_sampled_counts": counts("scale:20"),
    "q_drawn_counts": counts("sample:20"),
    "q_switch_probs": switch_probs,
    "q_move_probs": move_probs(True),
    "q_move_probs_printed": move_probs(False),
    "q_starts": starts,
    "q_forest_profile": forest_profile,
    "q_markov_k1": markov_model(1),
    "q_markov_k2": markov_model(2),
    "q_markov_backoff": markov_backoff,
    "q_prefix_tree": prefix_tree,
    "q_markov_sample": markov_sample,
    "q_sensitivity": sensitivity,
    "q_laplace": laplace,
    "q_budget_geometric": budget("geometric"),
    "q_budget_uniform": budget("uniform"),
    "q_tree_shape": tree_shape,
    "q_root_counts": root_counts,
    "q_model_error": model_error,
    "q_select_eps1": select_eps(1.0),
    "q_select_eps4": select_eps(4.0),
    "q_select_eps16": select_eps(16.0),
    "q_select_printed": select_eps(4.0, "printed"),
    "q_select_global": select_eps(4.0, "global_error"),
    "w5_selection_table": selection_table,
    "q_theta": theta,
    "q_pruned_adaptive": pruned("adaptive"),
    "q_pruned_fixed": pruned("fixed"),
    "q_pruned_ngram": pruned("ngram"),
    "q_pruned_none": pruned("none"),
    "q_renoised": pruned("adaptive", True),
    "q_renoised_combined": pruned("adaptive", "combine"),
    "q_false_nodes": false_nodes,
    "q_tree_error": tree_error,
    "q_prune_precision": prune_precision,
    "q_probabilities": probabilities,
    "q_direction_step": direction_step,
    "q_diameter": diameter,
    "q_diameter_hist": diameter_hist,
    "q_jsd_diameter": jsd_diameter,
    "q_trip_dist": trip_dist,
    "q_jsd_trip": jsd_trip,
    "q_cells_crossed": crossed,
    "q_top_patterns": top_patterns,
    "q_f1": f1,
    "q_turns": turn_rate,
    "q_trips_by_region": trips_by_region,
    "q_cells_cube": cells_cube,
    "q_baseline_tree": baseline_tree,
    "q_baseline_join": baseline_join,
    "w1_summary_events": summary(False),
    "w1_summary_orders": summary(True),
    "w11_model_size": model_size,
    "q_synthetic": wl.synthetic,
    "q_frontier": frontier,
    "q_consistent_tree": wl.consistent_tree,
    "q_baseline_reconstruct": wl.rebuilt,
    "w2_grid_sweep": wl.w2_grid_sweep,
    "w4_utility": wl.w4_utility,
    "w6_model_ablation": wl.w6_model_ablation,
    "w7_pruning_ablation": wl.w7_pruning_ablation,
    "w7_false_nodes": wl.w7_false_nodes,
    "w8_direction_sweep": wl.w8_direction_sweep,
    "w10_repeated": wl.w10_repeated,
}
