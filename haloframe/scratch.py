"""Where array files of a query go: the shared folder that the session names, else its warehouse; deleted at the end."""

from __future__ import annotations

import atexit
import contextlib
import uuid

from pyspark.sql import SparkSession

_written: list[tuple[SparkSession, str]] = []


def folder(spark: SparkSession, label: str) -> str:
    """A new folder. Both places are shared by all executors of a cluster, and local where the session is."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    path = f"{root.rstrip('/')}/haloframe-arrays/{label}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    return path


@atexit.register
def _clean() -> None:
    for spark, path in _written:
        with contextlib.suppress(Exception):  # the JVM may be gone already; nothing to delete then
            if spark.sparkContext._jsc is not None:
                target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
                target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
