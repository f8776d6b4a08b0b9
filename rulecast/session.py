"""What a running session needs for this package's Python functions."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> SparkSession:
    """Send this package to the executors, once for each application; they needn't have it installed."""
    sc = spark.sparkContext
    if getattr(sc, "_rulecast_shipped", None) is None:
        root = Path(__file__).resolve().parent
        path = os.path.join(tempfile.mkdtemp(prefix="rulecast-"), "rulecast.zip")
        with zipfile.ZipFile(path, "w") as z:
            for f in sorted(root.rglob("*.py")):
                z.write(f, str(Path("rulecast") / f.relative_to(root)))
        sc.addPyFile(path)
        sc._rulecast_shipped = path
    return spark
