"""Reading and writing: the given tables, point files of several formats, forests and synthetic sets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import ship

POINTS = "uid long, tid long, pos int, x long, y long"


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str]) -> DataFrame:
    """The named columns of a Parquet table; the scan reads these only."""
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def read_points(spark: SparkSession, path: str, kind: str = "parquet", schema: str = POINTS, **options) -> tuple[DataFrame, DataFrame]:
    """(points, rejected): a user's point files (parquet, csv, json, orc) by an explicit schema.

    Rows with a null coordinate or key, and malformed rows of text files, are rejected, not dropped unseen.
    """
    df = spark.read.format(kind).schema(schema).options(**options).load(path)
    bad = F.lit(False)
    for c in df.columns:
        bad = bad | F.col(c).isNull()
    return df.where(~bad), df.where(bad)


def project_latlon(df: DataFrame, south: float, west: float, north: float, east: float, unit: float = 0.01) -> DataFrame:
    """lat, lon inside the box -> x, y in `unit` metres east and north of its corner; rows outside are left out.

    The plane touches at the box's middle latitude; the box is a constant of the release, not taken from the data.
    """
    metres = 111_194.92664455873
    scale = F.cos(F.radians(F.lit((south + north) / 2)))
    inside = df.where(F.col("lat").between(south, north) & F.col("lon").between(west, east))
    return inside.withColumns({
        "x": F.floor((F.col("lon") - west) * metres * scale / unit).cast("long"),
        "y": F.floor((F.col("lat") - south) * metres / unit).cast("long"),
    })


def write_forest(forest: DataFrame, path: str) -> None:
    """Forest nodes as Parquet, by grid and level, sorted by key inside for row-group skipping."""
    forest.repartition("rs", "level").sortWithinPartitions("first", "moves", "tail").write.mode("overwrite").partitionBy("rs", "level").parquet(path)


def write_synthetic(points: DataFrame, path: str, kind: str = "parquet") -> None:
    points.write.mode("overwrite").format(kind).save(path)


def register_all(spark: SparkSession, sf_dir: str) -> list[str]:
    """Temporary views of the derived trajectory tables; returns their names."""
    from . import fixtures as fx

    made = {"traj_events": fx.traj_events, "traj_orders": fx.traj_orders, "traj_orders_year": fx.traj_orders_year, "seq_events": fx.seq_events}
    for name, make in made.items():
        make(spark, sf_dir).createOrReplaceTempView(name)
    return list(made)
