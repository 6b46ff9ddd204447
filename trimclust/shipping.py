"""Makes this package importable by executors that were not started with it on their path."""

from __future__ import annotations

import os
import tempfile
import zipfile

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Send the package to executors once a session; nothing where workers see it by PYTHONPATH."""
    sc = spark.sparkContext
    if getattr(sc, "_trimclust_shipped", False) or sc.master.startswith("local[") and _root() in os.environ.get("PYTHONPATH", "").split(os.pathsep):
        return
    target = os.path.join(tempfile.mkdtemp(), "trimclust_code.zip")
    with zipfile.ZipFile(target, "w") as z:
        for base, _, files in os.walk(os.path.join(_root(), "trimclust")):
            for f in files:
                if f.endswith(".py"):
                    full = os.path.join(base, f)
                    z.write(full, os.path.relpath(full, _root()))
    sc.addPyFile(target)
    sc._trimclust_shipped = True


def _root() -> str:
    return os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
