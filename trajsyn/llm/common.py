"""Shared helpers: reading tables, staging in the cluster's shared folder, held-out folds, components."""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..session import ship as _ship

ARROW_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"
_STAGED: list[tuple[SparkSession, str]] = []
_OWN: dict[str, str] = {}


def ship(spark: SparkSession | None = None, most: int = 2 << 20) -> None:
    """Send this package to the executors' Python workers, and bound what a worker holds of texts at once.

    A batch of Spark's default size can be tens of MB in each of the JVM, Arrow and Python; here it ends after
    `most` bytes.  A session that names a bound of its own keeps it.
    """
    spark = spark or SparkSession.active()
    if not getattr(spark, "_trajsyn_arrow", False):
        if not spark.sparkContext.getConf().contains(ARROW_BYTES):
            spark.conf.set(ARROW_BYTES, str(most))
        spark._trajsyn_arrow = True
    _ship(spark)


_worker: dict = {"now": None, "drop": {}}


def on_change(name: str, drop) -> None:
    """In a Python worker: how to give up what operator `name` keeps between batches."""
    _worker["drop"][name] = drop


def only(name: str) -> None:
    """Say which operator runs: a reused worker then gives up what the operators before it have kept."""
    if _worker["now"] != name:
        for other, drop in _worker["drop"].items():
            if other != name:
                drop()
        _worker["now"] = name
        trim()


def trim() -> None:
    """Hand freed memory back to the machine, where the C library can."""
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):
        pass


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: the one named by spark.checkpoint.dir, else one in the warehouse, which is shared, too.

    A temporary folder of this machine serves only where no other machine takes part (tests).
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not named and not spark.sparkContext.master.startswith("local"):
        named = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/trajsyn-stage"
    if not named:
        if "local" not in _OWN:
            _OWN["local"] = tempfile.mkdtemp(prefix="trajsyn-stage-")
        named = _OWN["local"]
    return named.rstrip("/")


def _drop(spark: SparkSession, path: str) -> None:
    try:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)
    except Exception:  # noqa: BLE001  the session may have ended; the folder's owner cleans it
        pass


@atexit.register
def _drop_all() -> None:
    for spark, path in _STAGED:
        if spark.sparkContext._jsc is not None:
            _drop(spark, path)


def staged(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet in the shared folder and read it back: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _STAGED.append((spark, path))
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path
    return out


def unstage(*dfs: DataFrame) -> None:
    """Delete staged tables that no later plan reads."""
    for df in dfs:
        path = getattr(df, "_staged_path", None)
        if path:
            _drop(df.sparkSession, path)
            _STAGED[:] = [x for x in _STAGED if x[1] != path]


def crc_fold(doc_id: Column, mod: int) -> Column:
    """crc32(doc_id as text) mod `mod`; -1 for a null id, which so is in no held-out fold."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % mod, F.lit(-1))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, mod: int, fold: int, most: int) -> DataFrame:
    """(text, y) of labelled documents outside the held-out fold: the ids of `most` labels, first in hash order.

    The bound is the caller's documented parameter; only a fit sees these rows.  The chosen ids are few and
    are broadcast, so no text is shuffled.  Rows with a null id, text or label take no part.
    """
    lab = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & (crc_fold(F.col("doc_id"), mod) != fold))
    lab = lab.select(F.col("doc_id").alias("__id"), F.col(label).cast("int").alias("y")).dropDuplicates(["__id"])
    lab = lab.orderBy(F.xxhash64("__id"), "__id").limit(most)
    return docs.select("doc_id", "text").where("text is not null").join(F.broadcast(lab), F.col("doc_id") == F.col("__id")).select("text", "y")


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, component) with component = least node reachable, by alternating star contraction.

    edges: (a, b) longs.  Every round lets the greater neighbours of a node point at its least neighbour, then
    links what a node points at with the least of them; it ends when the edges are stars, that is when each
    node has one smaller neighbour and none that has a smaller one itself, which is tested exactly.
    A node's neighbours are never gathered.  Nodes with more than 1,000 neighbours, and more than a 100,000th of
    all edges, are joined by broadcast: there are 200,000 of them at most.  The result is staged.
    """
    cur = staged(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "cc")
    for _ in range(rounds):
        ends = F.explode(F.array(F.struct(F.col("u").alias("x"), F.lit(1).alias("down"), F.lit(0).alias("up")), F.struct(F.col("v").alias("x"), F.lit(0).alias("down"), F.lit(1).alias("up"))))
        roles = cur.select(ends.alias("e")).groupBy("e.x").agg(F.sum("e.down").alias("down"), F.max("e.up").alias("up"))
        if roles.where("down > 1 or (down = 1 and up = 1)").isEmpty():
            break
        limit = max(1000, cur.count() // 100_000)
        both = cur.select("u", "v").union(cur.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")).select(F.col("u").alias("v"), F.least("u", "m").alias("m"), "n")
        hubs = F.broadcast(least.where(F.col("n") > limit).select("v", "m"))
        large = cur.join(hubs, "v").unionByName(cur.join(hubs, "v", "left_anti").join(least.drop("n"), "v")).select("u", "m")
        small = large.withColumn("v", F.min("m").over(W.partitionBy("u")))
        small = small.select(F.explode(F.array(F.struct("u", "v"), F.struct(F.col("m").alias("u"), "v"))).alias("e"))
        new = staged(small.select("e.u", "e.v").where("u <> v").distinct(), "cc")
        unstage(cur)
        cur = new
    else:
        raise RuntimeError("components did not settle")
    whole = cur.select(F.col("u").alias("node"), F.col("v").alias("component"))
    out = whole.union(cur.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
    out._staged_path = cur._staged_path
    return out
