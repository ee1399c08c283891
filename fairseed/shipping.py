"""Make this package importable in Python workers that don't find it on their own path."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parent.parent


def ship(spark: SparkSession) -> None:
    """Send the package to the workers once per context, unless PYTHONPATH has it for them."""
    sc = spark.sparkContext
    if getattr(sc, "_fairseed_shipped", False) or str(ROOT) in os.environ.get("PYTHONPATH", "").split(os.pathsep):
        return
    path = Path(tempfile.mkdtemp()) / "fairseed.zip"
    with zipfile.ZipFile(path, "w") as z:
        for f in sorted((ROOT / "fairseed").rglob("*.py")):
            z.write(f, f.relative_to(ROOT))
    sc.addPyFile(str(path))
    sc._fairseed_shipped = True
