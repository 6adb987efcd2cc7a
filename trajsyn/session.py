"""Making a session ready for this package: its code on the executors, its folder for tables between steps."""

from __future__ import annotations

import os
import tempfile
import zipfile

from pyspark.sql import SparkSession


def ship(spark: SparkSession | None = None) -> None:
    """Send this package to the executors' Python workers, once for each context."""
    sc = (spark or SparkSession.active()).sparkContext
    if getattr(sc, "_trajsyn_shipped", False):
        return
    top = os.path.dirname(os.path.abspath(__file__))
    path = os.path.join(tempfile.mkdtemp(prefix="trajsyn-code-"), "trajsyn_code.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, names in os.walk(top):
            for x in names:
                if x.endswith(".py"):
                    full = os.path.join(folder, x)
                    z.write(full, os.path.join("trajsyn", os.path.relpath(full, top)))
    sc.addPyFile(path)
    sc._trajsyn_shipped = True
