"""Plain Markov models over any finite symbol column, and the prefix tree on one grid without neighbour restriction."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.grid import cell

START, STOP = "^", "$"


def fit(seqs: DataFrame, order: int, by: tuple[str, ...] = ("uid",)) -> DataFrame:
    """ctx, next, cnt, p: transitions after contexts of `order` symbols; shorter ones only right after the start.

    seqs(by..., pos, sym).  A sequence runs from START over its symbols to STOP; a context is its symbols joined by blanks.
    """
    w = W.partitionBy(*by).orderBy("pos")
    df = seqs.select(*by, "pos", "sym", F.lead("sym").over(w).alias("__next"), F.row_number().over(w).alias("__i"), *[F.lag("sym", j).over(w).alias(f"__b{j}") for j in range(1, order)])
    back = [F.when(F.col("__i") > j, F.col(f"__b{j}")).when(F.col("__i") == j, START) for j in range(order - 1, 0, -1)]
    ctx = F.concat_ws(" ", *back, "sym")
    inner = df.select(ctx.alias("ctx"), F.coalesce("__next", F.lit(STOP)).alias("next"))
    heads = df.where("__i = 1").select(F.lit(START).alias("ctx"), F.col("sym").alias("next"))
    n = inner.union(heads).groupBy("ctx", "next").agg(F.count(F.lit(1)).alias("cnt"))
    return n.withColumn("p", F.col("cnt") / F.sum("cnt").over(W.partitionBy("ctx")))


def fit_all(seqs: DataFrame, order: int, by: tuple[str, ...] = ("uid",)) -> DataFrame:
    """The transitions of all orders 1..order with their order: the levels of a prefix tree of height order + 1."""
    out = None
    for o in range(1, order + 1):
        one = fit(seqs, o, by).withColumn("order", F.lit(o))
        out = one if out is None else out.unionByName(one)
    return out


def backoff(model: DataFrame, contexts: DataFrame) -> DataFrame:
    """ctx, order, next, p for wanted contexts: those of the longest suffix that the model knows."""
    parts = F.split("ctx", " ")
    n = F.size(parts)
    suffixes = contexts.select("ctx", F.explode(F.transform(F.sequence(F.lit(1), n), lambda k: F.struct(k.alias("o"), F.concat_ws(" ", F.slice(parts, -k, k)).alias("s")))).alias("x")).select("ctx", "x.o", "x.s")
    known = model.select("order", F.col("ctx").alias("s"), "next", "p")
    hit = suffixes.join(known, (suffixes.o == known.order) & (suffixes.s == known.s)).select("ctx", "order", "next", "p")
    return hit.withColumn("best", F.max("order").over(W.partitionBy("ctx"))).where("order = best").drop("best")


def cell_symbols(traj: DataFrame, v: int, l_max: int | None = None) -> DataFrame:
    """uid, tid, pos, sym: the cells of side v of each point (of the first l_max points) as text."""
    df = traj if l_max is None else traj.where(F.col("pos") <= l_max)
    return df.select("uid", "tid", "pos", F.concat_ws("_", cell("x", v), cell("y", v)).alias("sym"))


def prefix_tree(seqs: DataFrame, k: int, by: tuple[str, ...] = ("uid", "tid")) -> DataFrame:
    """level, gram, cnt of all grams of 1..k symbols."""
    w = W.partitionBy(*by).orderBy("pos")
    df = seqs.select("sym", *[F.lead("sym", j).over(w).alias(f"s{j}") for j in range(1, k)])
    grams = F.array(F.struct(F.lit(1).alias("level"), F.col("sym").alias("gram")), *[F.when(F.col(f"s{j}").isNotNull(), F.struct(F.lit(j + 1).alias("level"), F.concat_ws(" ", "sym", *[f"s{i}" for i in range(1, j + 1)]).alias("gram"))) for j in range(1, k)])
    rows = df.select(F.explode(F.filter(grams, lambda g: g.isNotNull())).alias("g"))
    return rows.groupBy("g.level", "g.gram").agg(F.count(F.lit(1)).alias("cnt"))


def sample(spark: SparkSession, model: DataFrame, n: int, l_max: int, seed: int = 0, most: int = 2_000_000) -> DataFrame:
    """sid, pos, sym of n sequences from a model of one order; the model's size is checked before it is broadcast."""
    rows = model.select("ctx", "next", "cnt").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError("the model is too large to broadcast")
    table: dict[str, tuple[list[str], list[int]]] = {}
    for r in sorted(rows):
        table.setdefault(r["ctx"], ([], []))
        table[r["ctx"]][0].append(r["next"])
        table[r["ctx"]][1].append(r["cnt"])
    order = max((len(c.split(" ")) for c in table), default=1)
    held = spark.sparkContext.broadcast(({c: (s, np.cumsum(k)) for c, (s, k) in table.items()}, order))

    def run(batches):
        lookup, width = held.value
        for pdf in batches:
            out = []
            for sid in pdf["id"].tolist():
                rng, past = np.random.default_rng([seed, sid]), [START]
                while len(past) <= l_max:
                    got = lookup.get(" ".join(past[-width:] if len(past) > 1 else past)) or lookup.get(past[-1])
                    if got is None:
                        break
                    nxt = got[0][int(np.searchsorted(got[1], rng.random() * got[1][-1], "right"))]
                    if nxt == STOP:
                        break
                    past.append(nxt)
                out += [(sid, i, s) for i, s in enumerate(past[1:], 1)]
            yield pd.DataFrame(out, columns=["sid", "pos", "sym"]).astype({"sid": "int64", "pos": "int32"})

    return spark.range(n).mapInPandas(run, "sid long, pos int, sym string")
