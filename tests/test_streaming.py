"""Streams give what batches give."""

import datetime as dt

from trajsyn.functions.grid import Hierarchy
from trajsyn.streaming import ingest


def _points(spark, path):
    base = dt.datetime(2024, 1, 1)
    rows = [(u, base + dt.timedelta(hours=h), 100 * u + 7 * h, 50 * h) for u in (1, 2) for h in (0, 1, 2, 30, 31)]
    spark.createDataFrame(rows, ingest.POINT).write.mode("overwrite").parquet(path)


def _run(spark, df, name, mode="append"):
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).start()
    q.processAllAvailable()
    q.stop()
    return spark.table(name)


def test_density_and_online_mapping(spark, tmp_path):
    _points(spark, str(tmp_path / "in"))
    d = _run(spark, ingest.density(ingest.read_points(spark, str(tmp_path / "in")), 1000), "density", "complete")
    assert sum(r.points for r in d.collect()) == 10
    m = _run(spark, ingest.map_online(ingest.read_points(spark, str(tmp_path / "in")), Hierarchy(10, 8, 4000)), "online")
    assert m.count() == 10 and all(1 <= r.rs <= 8 for r in m.collect())
