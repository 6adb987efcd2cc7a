"""Differential-privacy pieces: keyed Laplace noise, level budgets, the ledger, a sensitivity audit."""

from __future__ import annotations

import math
import secrets
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

GAMMA = 2 ** (1 / 3)
REDACTION = "spark.sql.redaction.string.regex"


def _secret() -> str:
    """A secret that the session blots out of every plan it shows."""
    spark = SparkSession.active()
    shown, own = spark.conf.get(REDACTION, None) or "", "secret-[0-9a-f]+"
    if own not in shown:
        spark.conf.set(REDACTION, f"{shown}|{own}" if shown else own)
    return "secret-" + secrets.token_hex(16)


def uniform(parts: list[Column | str], seed: str | int | None) -> Column:
    """A number in (0, 1) from the first 52 bits of md5(seed | parts): the same for any partitioning and any retry.

    seed None draws a secret seed for a release; it is kept nowhere but in the running plan, and explain, the
    UI and the event log show a placeholder for it.
    """
    seed = _secret() if seed is None else str(seed)
    text = F.concat_ws("|", F.lit(seed), *[(F.col(p) if isinstance(p, str) else p).cast("string") for p in parts])
    bits = F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("long")
    return (bits + 0.5) / F.lit(2.0**52)


def laplace(parts: list[Column | str], scale: Column | float, seed: str | int | None, grid: float | None = None) -> Column:
    """Laplace noise of the given scale by inverting its distribution at the keyed uniform; grid rounds it to multiples."""
    u = uniform(parts, seed)
    noise = -(F.lit(scale) if isinstance(scale, (int, float)) else scale) * F.signum(u - 0.5) * F.ln(1 - 2 * F.abs(u - 0.5))
    return F.round(noise / grid) * grid if grid else noise


def level_budget(eps: float, k: int, kind: str = "geometric") -> list[float]:
    """Budgets of the levels 0..k, which sum to eps: growing by GAMMA a level, or all the same."""
    if kind == "uniform":
        return [eps / (k + 1)] * (k + 1)
    first = eps * (GAMMA - 1) / (GAMMA ** (k + 1) - 1)
    return [first * GAMMA**i for i in range(k + 1)]


def budget_table(spark: SparkSession, eps: float, k: int, kind: str = "geometric") -> DataFrame:
    return spark.createDataFrame(list(enumerate(level_budget(eps, k, kind))), "level int, eps double")


@dataclass
class Ledger:
    """What part of the budget was spent where; check() holds the whole against the promise."""

    eps: float
    rows: list[tuple[str, int, int, float, float]] = field(default_factory=list)

    def spend(self, step: str, eps: float, rs: int = 0, level: int = -1, sensitivity: float = 1.0) -> None:
        self.rows.append((step, rs, level, eps, sensitivity))

    def total(self) -> float:
        """Grids share a level's budget, since an individual's weight on a level is at most 1 over all grids."""
        worst: dict[tuple[str, int], float] = {}
        for step, _, level, eps, _ in self.rows:
            worst[step, level] = max(worst.get((step, level), 0.0), eps)
        return sum(worst.values())

    def check(self) -> None:
        if self.total() > self.eps * (1 + 1e-9):
            raise ValueError(f"spent {self.total()} of {self.eps}")

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "step string, rs int, level int, eps double, sensitivity double")


def theta(level: int, k: int, below: list[float], budget: list[float]) -> float:
    """The count under which cutting a node's subtree lowers the expected error.

    below: descendants of the node on levels level + 1 .. k.  The unused budget is that of the levels below,
    the node's own release counted as spent; on level k nothing is cut.
    """
    if level >= k:
        return 0.0
    unused = sum(budget[level + 1 :])
    noise = sum(n / budget[level + 1 + j] ** 2 for j, n in enumerate(below))
    return math.sqrt(max(0.0, 2 / (k - level + 1) * (noise + 1 / budget[level] ** 2 - 1 / unused**2)))


def descendants(kind: str, level: int, k: int, cells: int, m: int) -> list[float]:
    """Descendants on each level below of a 'root', 'start' or 'cell' node in the regular tree of one grid."""
    deep = k - level
    if kind == "cell":
        return [9**j + m * 9 ** (j - 1) for j in range(1, deep + 1)]
    if kind == "start":
        return [float(cells)] + [cells * (9**j + m * 9 ** (j - 1)) for j in range(1, deep)] if deep else []
    out = [cells + 2.0]
    for j in range(1, deep):
        out.append(cells * (9**j + m * 9 ** (j - 1)) + 2 * (cells if j == 1 else cells * (9 ** (j - 1) + m * 9 ** (j - 2))))
    return out[:deep]


def theta_rows(cells: dict[int, int], k: int, budget: list[float], m: int, delta: float | None = None) -> list[tuple[int, int, str, float]]:
    """(rs, level, kind, threshold) for all inner kinds; with delta the slack for a noisy test is taken off."""
    out = []
    for rs, n in cells.items():
        for level in range(k):
            for kind in ("root",) if level == 0 else ("start", "cell") if level == 1 else ("cell",):
                t = theta(level, k, descendants(kind, level, k, n, m), budget)
                out.append((rs, level, kind, t - (math.log(1 / delta) / budget[level] if delta else 0.0)))
    return out


def audit_sensitivity(forest: DataFrame, without: DataFrame) -> DataFrame:
    """level, change: L1 distance of the weights of two forests, by level."""
    from ..operators.forest import KEY

    a = forest.select(*KEY, F.col("weight").alias("a"))
    b = without.select(*KEY, F.col("weight").alias("b"))
    both = a.join(b, KEY, "full_outer")
    return both.groupBy("level").agg(F.sum(F.abs(F.coalesce("a", F.lit(0.0)) - F.coalesce("b", F.lit(0.0)))).alias("change"))
