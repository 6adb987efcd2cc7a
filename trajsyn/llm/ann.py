"""Approximate nearest neighbours by cross-polytope hashing with multiprobe tables and exact reranking."""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W
from pyspark.sql.functions import pandas_udf

from .common import ship, staged


def hadamard(x: np.ndarray) -> np.ndarray:
    """The fast Walsh-Hadamard transform of each row (length a power of two), with orthonormal scale."""
    rows, n = x.shape
    h = 1
    while h < n:
        x = x.reshape(rows, n // (2 * h), 2, h)
        x = np.stack([x[:, :, 0] + x[:, :, 1], x[:, :, 0] - x[:, :, 1]], axis=2)
        h *= 2
    return x.reshape(rows, n) / np.sqrt(n)


def rotated(x: np.ndarray, table: int, seed: int) -> np.ndarray:
    """A pseudo-random rotation of the rows: three rounds of random signs and a Hadamard transform."""
    rng = np.random.default_rng([seed, table])
    for _ in range(3):
        x = hadamard(x * rng.choice(np.array([-1.0, 1.0]), x.shape[1]))
    return x


class CrossPolytope:
    """Hash tables over the vectors of one band of norms: a vector's bucket is the signed axis nearest to its rotation.

    Vectors of unequal norm get one more coordinate that lifts them to the band's largest norm, so that the largest
    inner product is the smallest angle; the number of coordinates is filled up to a power of two.
    Codes start at `base`.  `probes` buckets are visited in each of `visited` tables.
    """

    def __init__(self, dim: int, tables: int, share: float, norm: float, lift: bool, seed: int = 5, base: int = 0):
        self.dim, self.tables, self.norm, self.lift, self.seed, self.base = dim, tables, norm, lift, seed, base
        self.width = 1 << (dim + lift - 1).bit_length()
        self.buckets = 2 * self.width
        self.probes, self.visited = max(1, round(share * self.width)), tables

    def lifted(self, x: np.ndarray, query: bool) -> np.ndarray:
        out = np.zeros((len(x), self.width))
        out[:, : self.dim] = x
        if query:
            return out / np.sqrt((x * x).sum(axis=1, keepdims=True))
        if self.lift:
            out[:, self.dim] = np.sqrt(np.maximum(self.norm**2 - (x * x).sum(axis=1), 0))
        return out / self.norm

    def codes(self, x: np.ndarray) -> np.ndarray:
        """One code (table and bucket) for each table."""
        u, out = self.lifted(x, False), []
        for t in range(self.tables):
            y = rotated(u, t, self.seed)
            axis = np.abs(y).argmax(axis=1)
            out.append(self.base + t * self.buckets + 2 * axis + (y[np.arange(len(y)), axis] < 0))
        return np.stack(out, axis=1).astype(np.int32)

    def ordered(self, x: np.ndarray, table: int) -> np.ndarray:
        """All codes of a table, from the signed axis nearest to the rotated query to the farthest."""
        y = rotated(self.lifted(x, True), table, self.seed)
        both = np.stack([y, -y], axis=2).reshape(len(y), self.buckets)
        return self.base + table * self.buckets + np.argsort(-both, axis=1, kind="stable")

    def probed(self, x: np.ndarray) -> np.ndarray:
        """The codes of the buckets that each query visits."""
        return np.concatenate([self.ordered(x, t)[:, : self.probes] for t in range(self.visited)], axis=1).astype(np.int32)

    def widen(self, queries: np.ndarray, best: list[np.ndarray], recall: float, least: float) -> None:
        """Raise `probes` until the true neighbours `best` of sample queries are found: a share `recall` of all and
        `least` of each query's.  Where that would visit more than the whole band, the band is visited once, whole."""
        needs = []
        for q, v in zip(queries, best):
            if not len(v):
                continue
            codes, need = self.codes(v), np.full(len(v), self.buckets)
            for t in range(self.tables):
                place = np.empty(self.buckets, int)
                place[self.ordered(q[None], t)[0] - self.base - t * self.buckets] = np.arange(1, self.buckets + 1)
                need = np.minimum(need, place[codes[:, t] - self.base - t * self.buckets])
            needs.append(np.sort(need))
        if not needs:
            return
        every = np.sort(np.concatenate(needs))
        wanted = max(every[-int(-len(every) * recall // 1) - 1], *(n[-int(-len(n) * least // 1) - 1] for n in needs))
        if wanted > self.probes:
            self.probes = int(wanted)
            if self.probes * self.tables >= self.buckets:
                self.probes, self.visited = self.buckets, 1


def _band(norm2: Column) -> Column:
    """Norms within a factor of two share a band; norm 1 lies in the middle of one."""
    return F.floor(F.log2(norm2) / 2 + 0.5).cast("int")


def _row_codes(indexes: dict[int, CrossPolytope]):
    """The codes of a row in its band's tables; a row of a band without tables has code 0."""

    @pandas_udf("array<int>")
    def run(vectors: pd.Series, bands: pd.Series) -> pd.Series:
        out = np.empty(len(vectors), object)
        held = bands.to_numpy()
        for b in np.unique(held):
            at = np.flatnonzero(held == b)
            codes = indexes[b].codes(np.array(vectors.iloc[at].tolist(), float)) if b in indexes else np.zeros((len(at), 1), np.int32)
            for i, c in zip(at, codes):
                out[i] = c
        return pd.Series(out, dtype=object)

    return run


def _query_codes(indexes: dict[int, CrossPolytope], rest: bool):
    """The codes that a query visits in all bands, and code 0 if `rest`."""

    @pandas_udf("array<int>")
    def run(vectors: pd.Series) -> pd.Series:
        if not len(vectors):
            return pd.Series([], dtype=object)
        x = np.array(vectors.tolist(), float)
        codes = [np.zeros((len(x), int(rest)), np.int32), *(i.probed(x) for i in indexes.values())]
        return pd.Series(list(np.concatenate(codes, axis=1)), dtype=object)

    return run


def _best_of_sample(held: DataFrame, queries: list, bands: list[int], k: int) -> dict[tuple[int, int], np.ndarray]:
    """(band, place of a sample query) -> its k best vectors of that band, by a scan that keeps k for each task."""
    q, qid = np.array([r.v for r in queries], float), np.array([r.query_id for r in queries])

    def scan(batches):
        best: dict[int, list] = {}
        for pdf in batches:
            for b, part in pdf[pdf.band.isin(bands)].groupby("band"):
                v, vid = np.array(part.v.tolist(), float), part.vec_id.to_numpy()
                s = q @ v.T
                s[qid[:, None] == vid[None, :]] = -np.inf
                best.setdefault(int(b), [(np.zeros(0), np.zeros((0, q.shape[1])))] * len(q))
                for i in range(len(q)):
                    top = np.argsort(-s[i], kind="stable")[:k]
                    top = top[np.isfinite(s[i, top])]
                    score, vec = np.concatenate([best[b][i][0], s[i, top]]), np.concatenate([best[b][i][1], v[top]])
                    keep = np.argsort(-score, kind="stable")[:k]
                    best[b][i] = (score[keep], vec[keep])
        rows = [(b, i, float(s), x.tolist()) for b, lists in best.items() for i, (score, vec) in enumerate(lists) for s, x in zip(score, vec)]
        yield pd.DataFrame(rows, columns=["band", "i", "score", "v"]).astype({"band": "int32", "i": "int32", "score": "float64"})

    found = held.select("vec_id", "v", "band").mapInPandas(scan, "band int, i int, score double, v array<double>")
    w = W.partitionBy("band", "i").orderBy(F.desc("score"), "v")
    out: dict[tuple[int, int], list] = {}
    for r in found.withColumn("n", F.row_number().over(w)).where(F.col("n") <= k).collect():
        out.setdefault((r.band, r.i), []).append(r.v)
    return {key: np.array(v, float) for key, v in out.items()}


def _rerank(k: int):
    """The k best ids of one block of a bucket for each query that probes it, by exact inner products."""

    def run(key: tuple, vectors: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        empty = pd.DataFrame({"query_id": [], "vec_id": [], "score": []}).astype({"query_id": "int64", "vec_id": "int64", "score": "float64"})
        if not len(vectors) or not len(queries):
            return empty
        v, q = np.array(vectors.v.tolist(), float), np.array(queries.v.tolist(), float)
        vid, qid = vectors.vec_id.to_numpy(), queries.query_id.to_numpy()
        most, out = k + len(vid) - len(np.unique(vid)), []  # so many rows have k ids at least
        for at in range(0, len(q), 512):
            part, pid = q[at : at + 512], qid[at : at + 512]
            s = part @ v.T
            s[pid[:, None] == vid[None, :]] = -np.inf
            least = np.partition(s, max(0, s.shape[1] - most), axis=1)[:, max(0, s.shape[1] - most)]
            slack = 1e-9 * np.maximum(1, np.sqrt((part * part).sum(axis=1)) * np.sqrt((v * v).sum(axis=1).max()))
            i, j = np.nonzero((s >= (least - slack)[:, None]) & np.isfinite(s))
            exact = (part[i] * v[j]).sum(axis=1)
            order = np.lexsort((-exact, vid[j], i))
            i, j, exact = i[order], j[order], exact[order]
            new = np.ones(len(i), bool)
            new[1:] = (i[1:] != i[:-1]) | (vid[j[1:]] != vid[j[:-1]])
            i, j, exact = i[new], j[new], exact[new]
            order = np.lexsort((vid[j], -exact, i))
            i, j, exact = i[order], j[order], exact[order]
            keep = np.arange(len(i)) - np.searchsorted(i, i) < k
            out.append(pd.DataFrame({"query_id": pid[i[keep]], "vec_id": vid[j[keep]], "score": exact[keep]}))
        return pd.concat(out)

    return run


def nearest(vectors: DataFrame, queries: Column, k: int = 20, tables: int = 6, share: float = 0.375, block: int = 4096, small: int = 512, sample: int = 64, recall: float = 0.95, least: float = 0.5) -> DataFrame:
    """(query_id, rank, vec_id, score): for each row of vectors(vec_id, embedding) where `queries` holds, its k
    nearest of all other rows by inner product in double precision, ties to the smaller vec_id.

    Rows are split into bands of norms, each with an index of its own, as one large norm would else press the
    angles of all others together.  A query visits every band: of a band of at most `small` rows all rows,
    of others the `share` of axes nearest to it in each of `tables` tables.  The true neighbours of `sample`
    queries are found by a scan of all rows; where the visited buckets hold less than `recall` of them in a band, or
    less than `least` of one query's, more buckets are visited, up to the whole band.  A bucket of more than `block` rows is met in blocks, all of which every
    probing query visits, so crowded buckets are neither cut nor read by one task.  Of rows with the same
    vector only the k + 1 smallest ids can be among any k nearest, so further copies are left out of
    the tables (an exact rule); a repeated row counts once.  Null ids, and vectors that are null, zero, of another
    length than most, or with null or non-finite components take no part.  A query that has met fewer than k ids
    then visits all rows, so it gets k neighbours, or all others if there are fewer.
    """
    spark = vectors.sparkSession
    ship(spark)
    v = F.transform("embedding", lambda x: x.cast("double"))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v"), F.coalesce(queries, F.lit(False)).alias("asks"))
    odd = F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    rows = rows.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & ~F.coalesce(odd, F.lit(True)))
    rows = rows.withColumn("norm2", F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)).where("norm2 > 0").withColumn("band", _band(F.col("norm2")))
    stats = rows.groupBy(F.size("v").alias("d"), "band").agg(F.count(F.lit(1)).alias("n"), F.max("norm2").alias("m"), F.min("norm2").alias("least")).collect()
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    if not stats:
        return empty
    dims = Counter()
    for r in stats:
        dims[r["d"]] += r["n"]
    dim = min(dims, key=lambda d: (-dims[d], d))
    stats = sorted((r for r in stats if r["d"] == dim), key=lambda r: r["band"])
    indexes, base = {}, 1
    for r in stats:
        if r["n"] > small:
            indexes[r["band"]] = CrossPolytope(dim, tables, share, float(r["m"]) ** 0.5, lift=r["least"] < r["m"] * (1 - 1e-6), base=base)
            base += tables * indexes[r["band"]].buckets
    rest = len(indexes) < len(stats)
    rows = rows.where(F.size("v") == dim).groupBy("vec_id", "v", "band").agg(F.max("asks").alias("asks"))
    # copies of one vector: the k + 1 smallest ids of each of 64 shares first, so no task orders them all
    part = F.pmod(F.xxhash64("vec_id"), F.lit(64))
    some = W.partitionBy("v", part).orderBy("vec_id")
    copies = W.partitionBy("v").orderBy("vec_id")
    held = rows.withColumn("__copy", F.row_number().over(some)).where(F.col("__copy") <= k + 1)
    held = held.withColumn("__copy", F.row_number().over(copies)).where(F.col("__copy") <= k + 1)
    held = staged(held.select("vec_id", "v", "band", _row_codes(indexes)(F.col("v"), F.col("band")).alias("codes")), "ann-index")
    asking = rows.where("asks").select(F.col("vec_id").alias("query_id"), "v")
    if indexes:
        some = asking.orderBy(F.xxhash64("query_id"), "query_id", "v").limit(sample).collect()
        true = _best_of_sample(held, some, list(indexes), k) if some else {}
        for b, index in indexes.items():
            index.widen(np.array([r.v for r in some], float), [true.get((b, i), np.zeros((0, dim))) for i in range(len(some))], recall, least)
    sizes = held.select(F.explode("codes").alias("code")).groupBy("code").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks")).collect()
    sizes = [(r["code"], r["blocks"]) for r in sizes]

    def blocks_of(df: DataFrame) -> DataFrame:
        return df.join(F.broadcast(spark.createDataFrame(sizes, "code int, blocks int")), "code")

    placed = blocks_of(held.select("vec_id", "v", F.explode("codes").alias("code")))
    placed = placed.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).cast("int"))
    asked = blocks_of(asking.select("query_id", "v", F.explode(_query_codes(indexes, rest)(F.col("v"))).alias("code")))
    asked = asked.withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    schema = "query_id long, vec_id long, score double"
    found = placed.groupBy("code", "block").cogroup(asked.groupBy("code", "block")).applyInPandas(_rerank(k), schema)

    def best_of(found: DataFrame) -> DataFrame:
        best = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
        ranked = W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
        return best.withColumn("rank", F.row_number().over(ranked)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")

    out = staged(best_of(found), "ann-best")
    wanted = min(k, held.select("vec_id").distinct().limit(k + 1).count() - 1)
    full = out.groupBy("query_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= wanted).select("query_id")
    few = staged(asking.join(full, "query_id", "left_anti"), "ann-few") if wanted > 0 else asking.limit(0)
    if few.isEmpty():
        return out
    n_blocks = -(-held.count() // block)
    every = held.select("vec_id", "v", F.lit(0).alias("code"), F.pmod(F.xxhash64("vec_id"), F.lit(n_blocks)).cast("int").alias("block"))
    again = few.select("query_id", "v", F.lit(0).alias("code"), F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1))).alias("block"))
    rest_found = every.groupBy("code", "block").cogroup(again.groupBy("code", "block")).applyInPandas(_rerank(k), schema)
    return out.join(few.select("query_id").distinct(), "query_id", "left_anti").unionByName(best_of(rest_found))
