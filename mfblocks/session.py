"""What a session needs so that executors can import this package."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Send this package to the executors, once per application; settings stay as they are."""
    sc = spark.sparkContext
    if sc.applicationId not in _shipped:
        here = Path(__file__).resolve().parent
        path = os.path.join(tempfile.mkdtemp(prefix="mfblocks-code-"), f"{here.name}.zip")
        with zipfile.ZipFile(path, "w") as z:
            for f in sorted(here.rglob("*.py")):
                z.write(f, f.relative_to(here.parent).as_posix())
        sc.addPyFile(path)
        _shipped.add(sc.applicationId)
    return spark
