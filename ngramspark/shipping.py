"""Sends this package to the executors, so that Python workers find it wherever they run."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_SENT: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Once for each application: adds a zip of the package to the session's Python files."""
    context = spark.sparkContext
    if context.applicationId not in _SENT:
        _SENT.add(context.applicationId)
        root = Path(__file__).resolve().parent
        path = os.path.join(tempfile.mkdtemp(prefix="package-"), f"{root.name}.zip")
        with zipfile.ZipFile(path, "w") as z:
            for f in sorted(root.rglob("*.py")):
                z.write(f, str(f.relative_to(root.parent)))
        context.addPyFile(path)
    return spark
