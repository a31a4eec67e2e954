"""Make this package importable in Python workers."""

from __future__ import annotations

import os
import shutil
import tempfile
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parents[2]


def ship(spark: SparkSession) -> SparkSession:
    """Local workers get the repository on PYTHONPATH; cluster workers get a zip of the package."""
    sc = spark.sparkContext
    if sc.master.startswith("local"):
        parts = [p for p in sc.environment.get("PYTHONPATH", "").split(os.pathsep) if p]
        if str(ROOT) not in parts:
            sc.environment["PYTHONPATH"] = os.pathsep.join([str(ROOT), *parts])
    elif not getattr(sc, "_rankstream_shipped", False):
        made = shutil.make_archive(f"{tempfile.mkdtemp()}/rankstream", "zip", ROOT, "rankstream")
        sc.addPyFile(made)
        sc._rankstream_shipped = True
    return spark
