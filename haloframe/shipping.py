"""Makes this package importable in the Python workers of a session that was started elsewhere."""

from __future__ import annotations

import io
import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

PACKAGE = Path(__file__).resolve().parent

_shipped: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Send the package's sources to the executors, once per application.

    Workers that already find the package by PYTHONPATH get nothing.
    """
    app = spark.sparkContext.applicationId
    paths = {os.path.realpath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p}
    if app in _shipped or str(PACKAGE.parent) in paths:
        return spark
    body = io.BytesIO()
    with zipfile.ZipFile(body, "w") as z:
        for f in sorted(PACKAGE.rglob("*.py")):
            z.write(f, f.relative_to(PACKAGE.parent))
    folder = tempfile.mkdtemp(prefix="haloframe-")
    path = Path(folder, "haloframe_src.zip")
    path.write_bytes(body.getvalue())
    spark.sparkContext.addPyFile(str(path))  # the driver serves it; executors keep their own copy
    _shipped.add(app)
    return spark
