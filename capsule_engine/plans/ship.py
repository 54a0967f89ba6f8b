"""Making the package importable where tasks run."""

from __future__ import annotations

import os
import tempfile
import zipfile

from pyspark.sql import SparkSession

ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
_SHIPPED: set[str] = set()


def on_path() -> bool:
    """Whether Python workers started by this process find the package by themselves."""
    paths = os.environ.get("PYTHONPATH", "").split(os.pathsep)
    return ROOT in map(os.path.abspath, filter(None, paths)) or os.path.abspath(os.getcwd()) == ROOT


def ship(spark: SparkSession) -> None:
    """Sends the package to the executors once per application, unless workers find it already."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED or on_path():
        return
    base = os.path.join(ROOT, "capsule_engine")
    path = os.path.join(tempfile.mkdtemp(prefix="capsule-ship-"), "capsule_engine.zip")
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for folder, _, names in os.walk(base):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.relpath(full, ROOT))
    spark.sparkContext.addPyFile(path)
    _SHIPPED.add(app)
