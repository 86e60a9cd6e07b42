"""Sends the package to the executors, whose Python may not have it."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Add the package's modules to the session's Python files, once per session."""
    sc = spark.sparkContext
    if getattr(sc, "_viewmend_shipped", False):
        return
    here = Path(__file__).resolve().parent
    folder = tempfile.mkdtemp(prefix="viewmend-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)  # executors fetch it from the driver while the session lives
    path = Path(folder) / "viewmend_modules.zip"
    with zipfile.ZipFile(path, "w") as z:
        for f in sorted(here.rglob("*.py")):
            z.write(f, f"viewmend/{f.relative_to(here)}")
    sc.addPyFile(str(path))
    sc._viewmend_shipped = True
