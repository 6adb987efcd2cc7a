"""The engine for SQL users: temporary SQL functions, table functions, and measures as aggregates."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..session import ship
from .grid import CELL

SQL = {
    "grid_cell": "(c BIGINT, v BIGINT) RETURNS BIGINT RETURN (c - pmod(c, v)) div v",
    "move_code": "(x1 BIGINT, y1 BIGINT, x2 BIGINT, y2 BIGINT) RETURNS BIGINT RETURN CASE WHEN abs(x2 - x1) <= 1 AND abs(y2 - y1) <= 1 THEN (y2 - y1 + 1) * 3 + x2 - x1 + 2 END",
    "keyed_uniform": "(seed STRING, key STRING) RETURNS DOUBLE RETURN (CAST(conv(substr(md5(CAST(concat_ws('|', seed, key) AS BINARY)), 1, 13), 16, 10) AS BIGINT) + 0.5) / 4503599627370496D",
    "keyed_laplace": "(scale DOUBLE, seed STRING, key STRING) RETURNS DOUBLE RETURN -scale * signum(keyed_uniform(seed, key) - 0.5) * ln(1 - 2 * abs(keyed_uniform(seed, key) - 0.5))",
}


class CrossedCells:
    """Rows (i, cx, cy): the cells of side v on the straight line between two points."""

    def eval(self, x1: int, y1: int, x2: int, y2: int, v: int) -> Iterator[tuple[int, int, int]]:
        cuts = {0.0, 1.0}
        for a, b in ((x1, x2), (y1, y2)):
            for g in range(min(a // v, b // v) + 1, max(a // v, b // v) + 1):
                cuts.add((g * v - a) / (b - a))
        t = sorted(cuts)
        last, i = None, 0
        for p, q in zip(t, t[1:]):
            m = (p + q) / 2
            c = (math.floor((x1 + m * (x2 - x1)) / v), math.floor((y1 + m * (y2 - y1)) / v))
            if c != last:
                i += 1
                yield i, *c
                last = c


class TreeChildren:
    """Rows (move, target, cx, cy): the nine stay children inside n x n cells, then a child for each other grid and the stop."""

    def eval(self, rs: int, cx: int, cy: int, n: int, grids: int) -> Iterator[tuple[int, int, int, int]]:
        for m in range(9):
            x, y = cx + m % 3 - 1, cy + m // 3 - 1
            if 0 <= x < n and 0 <= y < n:
                yield m + 1, rs, x, y
        for t in range(grids + 1):
            if t != rs:
                yield 0, t, -1, -1


def _jsd(p: pd.Series, q: pd.Series) -> float:
    total = 0.0
    for a, b in zip(p.fillna(0), q.fillna(0)):
        m = (a + b) / 2
        total += (a * math.log(a / m) if a > 0 else 0) / 2 + (b * math.log(b / m) if b > 0 else 0) / 2
    return total


def register(spark: SparkSession, model=None, l_max: int = 60) -> list[str]:
    """Register all functions in the session; with a compiled sampler model also sample_trajectories(n, seed, alpha, window)."""
    ship(spark)
    for name, body in SQL.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    spark.udtf.register("crossed_cells", udtf(CrossedCells, returnType="i int, cx long, cy long"))
    spark.udtf.register("tree_children", udtf(TreeChildren, returnType="move int, target int, cx int, cy int"))

    @pandas_udf("double")
    def jsd_of(p: pd.Series, q: pd.Series) -> float:
        return _jsd(p, q)

    spark.udf.register("jsd_of", jsd_of)
    names = [*SQL, "crossed_cells", "tree_children", "jsd_of"]
    if model is not None:
        import numpy as np

        held = spark.sparkContext.broadcast(model)

        class SampleTrajectories:
            def eval(self, n: int, seed: int, alpha: float, window: int) -> Iterator[tuple]:
                for sid in range(n):
                    trip = held.value.walk(np.random.default_rng([seed, sid]), l_max, alpha, window, "weighted", "uniform")
                    for i, (rs, cx, cy) in enumerate(trip):
                        yield sid, i + 1, rs, cx, cy

        spark.udtf.register("sample_trajectories", udtf(SampleTrajectories, returnType="sid long, pos int, rs int, cx int, cy int"))
        names.append("sample_trajectories")
    return names


def cell_number(cx: int, cy: int) -> int:
    return cx * CELL + cy
