"""Sessions, and the package's way to Python workers."""

from __future__ import annotations

import os
import shutil
import tempfile
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parent.parent
_shipped: set[str] = set()


def session(app: str = "derivex", cpus: int | str = "*", **conf: str) -> SparkSession:
    """A local session with the settings the library is tested with; a cluster brings its own session."""
    builder = SparkSession.builder.master(f"local[{cpus}]").appName(app)
    settings = {
        "spark.sql.session.timeZone": "UTC",
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.shuffle.partitions": "8",
        "spark.ui.enabled": "false",
        "spark.ui.showConsoleProgress": "false",
        "spark.driver.memory": "8g",
        **conf,
    }
    for key, value in settings.items():
        builder = builder.config(key, value)
    return builder.getOrCreate()


def ship(spark: SparkSession) -> None:
    """Make ``import derivex`` work in Python workers: by path where they share it, else by sending the package once."""
    context = spark.sparkContext
    if str(ROOT) in os.environ.get("PYTHONPATH", "").split(os.pathsep) or context.applicationId in _shipped:
        return
    folder = tempfile.mkdtemp(prefix="derivex-ship-")
    archive = shutil.make_archive(f"{folder}/derivex_package", "zip", ROOT, "derivex")
    context.addPyFile(archive)
    _shipped.add(context.applicationId)
