"""Streaming operators, each also runnable on the given events as a finite stream.

Event files are written one after another, in event order, so that a watermark never runs ahead of them; the stream is
driven to its end by AvailableNow and its result read back from a Parquet sink in the shared folder.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from haloframe.neighborhood import discover, to_numpy
from haloframe.operators import stencils as st
from haloframe.operators.stencil_sql import stencil_sql
from haloframe.scratch import folder
from haloframe.sources.tables import load

QUERIES: dict = {}
SQL: dict[str, str] = {}

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double"
FILES = 4


def cells(spark: SparkSession, path: str, schema: str = SCHEMA) -> DataFrame:
    """A stream of the cells that arrive as files in a folder, oldest first, one file a micro-batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def as_files(spark: SparkSession, d: str, late: bool = False) -> str:
    """The events cut by id into ``FILES`` files with distinct times; ``late`` sends the first file once more at the end."""
    path = folder(spark, "stream")
    events = load(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    step = int(events.agg(F.max("event_id")).first()[0]) // FILES + 1
    for k in [*range(FILES), *[0] * late]:
        events.where((F.col("event_id") >= k * step) & (F.col("event_id") < (k + 1) * step)).coalesce(1).write.mode("append").parquet(path)
    return path


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return its output as a table."""
    spark = stream.sparkSession
    out, check = folder(spark, "sink"), folder(spark, "offsets")
    query = stream.writeStream.outputMode(mode).format("parquet").option("path", out).option("checkpointLocation", check).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def _windowed(window) -> Callable:
    def query(spark, d):
        s = cells(spark, as_files(spark, d)).withWatermark("ts", "1 hour")
        counted = s.groupBy(window(F.col("ts")).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
        return drained(counted.select(F.unix_seconds("w.start").alias("start"), F.unix_seconds("w.end").alias("stop"), "event_type", "n"))

    return query


_LAST = "(SELECT epoch_us(max(ts)) - 3600000000 FROM events)"
QUERIES["stream_tumbling"] = _windowed(lambda t: F.window(t, "1 day"))
SQL["stream_tumbling"] = f"""
WITH e AS (SELECT CAST(floor(epoch(date_trunc('day', ts))) AS BIGINT) AS start, event_type FROM events)
SELECT start, start + 86400 AS stop, event_type, count(*) AS n FROM e GROUP BY ALL HAVING (start + 86400) * 1000000 <= {_LAST}"""
QUERIES["stream_sliding"] = _windowed(lambda t: F.window(t, "1 day", "12 hours"))
SQL["stream_sliding"] = f"""
WITH e AS (SELECT CAST(floor(epoch(ts) / 43200) AS BIGINT) * 43200 - 43200 * unnest([0, 1]) AS start, event_type FROM events)
SELECT start, start + 86400 AS stop, event_type, count(*) AS n FROM e GROUP BY ALL HAVING (start + 86400) * 1000000 <= {_LAST}"""
QUERIES["stream_session"] = _windowed(lambda t: F.session_window(t, "5 minutes"))


def stream_late_drop(spark, d):
    """The first file comes again at the end: its rows lie behind the watermark and are not counted twice."""
    s = cells(spark, as_files(spark, d, late=True)).withWatermark("ts", "1 hour")
    counted = s.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(counted.select(F.unix_seconds("w.start").alias("start"), F.unix_seconds("w.end").alias("stop"), "event_type", "n"))


QUERIES["stream_late_drop"] = stream_late_drop
SQL["stream_late_drop"] = SQL["stream_tumbling"]


def stream_dedup(spark, d):
    """Repeated cells within the watermark pass once."""
    s = cells(spark, as_files(spark, d))
    twice = s.union(s.where("event_id % 3 = 0")).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])
    return drained(twice.select("event_id", "value"))


QUERIES["stream_dedup"] = stream_dedup
SQL["stream_dedup"] = "SELECT event_id, value FROM events"


def stream_static_join(spark, d):
    names = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return drained(cells(spark, as_files(spark, d)).join(names, "user_id").select("event_id", "c_mktsegment"))


QUERIES["stream_static_join"] = stream_static_join
SQL["stream_static_join"] = "SELECT event_id, c_mktsegment FROM events JOIN customer ON c_custkey = user_id"


def stream_grid_sink(spark, d):
    """Micro-batches append their cells to chunk files, sorted by position inside each."""
    out, check = folder(spark, "grid"), folder(spark, "offsets")

    def append(batch: DataFrame, epoch: int) -> None:
        rows = batch.select(F.floor(F.col("event_id") / 1000).cast("long").alias("cid"), F.col("event_id").alias("i"), F.col("value").alias("v"))
        rows.repartition("cid").sortWithinPartitions("cid", "i").write.mode("overwrite").parquet(f"{out}/epoch={epoch}")  # a retried epoch replaces itself

    cells(spark, as_files(spark, d)).writeStream.foreachBatch(append).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).select("cid", "i", "v")


QUERIES["stream_grid_sink"] = stream_grid_sink
SQL["stream_grid_sink"] = "SELECT event_id // 1000 AS cid, event_id AS i, value AS v FROM events"

#: Cells of one key, so that state and order stay with the key.
SPAN = 1000


def stencil_1d(stream: DataFrame, fn: Callable, index: str, attr: str, span: int = SPAN) -> DataFrame:
    """(i, value): a stencil over cells that arrive in order, its results delayed by the neighbours it waits for.

    Cells are keyed by runs of ``span`` positions, each cell also sent to the runs whose halo it lies in. A key's state
    is what later results still need: the last ``lo`` cells and those waiting for their right neighbours. A run is
    complete when its last reachable neighbour has arrived; ends of the series stay null and are emitted never.
    """
    access = discover(fn, 1, (attr,))
    (node,) = access.outputs.values()
    lo, hi = access.halo.lo[0], access.halo.hi[0]
    first, last = F.floor((F.col(index) - hi) / span), F.floor((F.col(index) + lo) / span)
    keyed = stream.select(F.col(index).alias("i"), F.col(attr).cast("double").alias("v"), F.explode(F.sequence(first, last)).alias("run"))

    def step(key, batches, state):
        at, values, done = state.get if state.exists else ([], [], -(1 << 62))
        held = dict(zip(at, values))
        for pdf in batches:
            held.update(zip(pdf["i"].tolist(), pdf["v"].tolist()))
        (run,) = key
        out = []
        for i in sorted(held):
            if i > done and run * span <= i < (run + 1) * span and all(i + o[0] in held for o in access.offsets):
                value, _ = to_numpy(node, lambda o, a: (held[i + o[0]], True))
                out.append((i, float(value)))
        done = max((i for i, _ in out), default=done)
        keep = {i: v for i, v in held.items() if i > done - lo}
        state.update((list(keep), list(keep.values()), done))
        yield pd.DataFrame([(i, v) for i, v in out], columns=["i", "value"])

    return keyed.groupBy("run").applyInPandasWithState(step, "i long, value double", "i array<long>, v array<double>, done long", "append", GroupStateTimeout.NoTimeout)


_smooth = st.moving_average(1, 0, 2, 1, weights=(0.5, 0.75, 1.0, 0.25))
QUERIES["stream_stencil_1d"] = lambda spark, d: drained(stencil_1d(cells(spark, as_files(spark, d)), _smooth, "event_id", "value"))
SQL["stream_stencil_1d"] = f"SELECT * FROM ({stencil_sql('event_seq', _smooth)}) WHERE value IS NOT NULL"
