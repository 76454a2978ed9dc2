"""Tables written between stages, in the folder that every executor can reach."""

from __future__ import annotations

import atexit
import contextlib
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_written: list[tuple[SparkSession, str]] = []


def scratch_root(spark: SparkSession) -> str:
    """The cluster's ``spark.checkpoint.dir``, or its warehouse where that is unset; executors share both."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{root.rstrip('/')}/haloframe"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` as Parquet to the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{label}-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.option("compression", "zstd").parquet(path)
    _written.append((spark, path))
    out = spark.read.schema(schema).parquet(path)
    out._scratch_path = path
    return out


#: Cells (rows and array entries) up to which a measured side of a join is broadcast: some 20 MB in memory.
BROADCAST_CELLS = 1_000_000


def small_side(df: DataFrame, weight: str = "1") -> DataFrame:
    """``df`` marked for broadcast if its measured weight is within ``BROADCAST_CELLS``; else as it is, to be shuffled.

    ``weight`` is an SQL expression per row; the measuring reads one column of a written table.
    """
    total = df.agg(F.sum(F.expr(weight)).alias("w")).first()["w"] or 0
    return F.broadcast(df) if total <= BROADCAST_CELLS else df


def release(*frames: DataFrame) -> None:
    """Delete tables made by :func:`materialize` that no later stage reads."""
    for df in frames:
        path = getattr(df, "_scratch_path", None)
        if path:
            _delete(df.sparkSession, path)
            _written[:] = [w for w in _written if w[1] != path]


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _clean() -> None:
    for spark, path in _written:
        with contextlib.suppress(Exception):  # the JVM may be gone already; nothing to delete then
            if spark.sparkContext._jsc is not None:
                _delete(spark, path)
