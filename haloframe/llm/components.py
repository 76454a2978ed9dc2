"""Connected components of a graph held as a table of edges, by alternating large and small stars.

Each round is two min-aggregations and two equi-joins. Hubs are met by pre-aggregation before the shuffle and by AQE's
splitting of skewed joins; no node's neighbours are ever gathered in one task, and each round's table is written to the
shared folder, so a lost executor costs one round at most.

Edges may be contracted first: every chunk of so many edges is replaced by stars that connect the same nodes, in the
task that reads it and without a shuffle. If these fit one chunk together, contracting them once more gives the result.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from haloframe.llm.scratch import materialize, release


def _signature(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("c"), F.least("a", "m").alias("m"))
    joined = both.where(F.col("b") > F.col("a")).join(least, F.col("a") == F.col("c"))
    return joined.where(F.col("b") != F.col("m")).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where(F.col("a") != F.col("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("c"), "m")
    moved = down.join(least, F.col("a") == F.col("c")).where(F.col("b") != F.col("m")).select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select(F.col("c").alias("a"), F.col("m").alias("b"))).distinct()


def _contracted(edges: DataFrame, chunk: int, names: tuple[str, str], roots: bool) -> DataFrame:
    """Stars (node, least node), by the given names, that connect what each ``chunk`` edges connect; ``roots``: also the
    least nodes themselves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        up: dict = {}
        held = 0

        def root(x):
            while up[x] != x:
                up[x] = x = up[up[x]]
            return x

        def close() -> Iterator[pa.RecordBatch]:
            nodes = list(up)
            least = [root(x) for x in nodes]
            stars = pa.RecordBatch.from_arrays([pa.array(nodes, dtype), pa.array(least, dtype)], names=list(names))
            yield stars if roots else stars.take(pa.array([i for i, (x, y) in enumerate(zip(nodes, least)) if x != y], pa.int64()))
            up.clear()

        for batch in batches:
            dtype = batch.column(0).type
            for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                up.setdefault(a, a)
                up.setdefault(b, b)
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
            held += batch.num_rows
            if held >= chunk:
                yield from close()
                held = 0
        if held:
            yield from close()

    kind = edges.schema["a"].dataType.simpleString()
    return edges.mapInArrow(run, f"{names[0]} {kind}, {names[1]} {kind}")


def connected_components(edges: DataFrame, label: str = "cc", chunk: int = 0) -> DataFrame:
    """(node, component) for every node of ``edges`` (columns a, b), component being its smallest reachable node.

    Loops and repeated edges are harmless and nulls are dropped; nodes without another node get no row. With ``chunk``,
    edges are contracted first, in chunks of so many; their nodes are of a type that Python orders as Spark does.
    """
    loose = edges.select("a", "b").where(F.col("a") != F.col("b"))
    stars = None
    if chunk:
        loose = stars = materialize(_contracted(loose, chunk, ("a", "b"), roots=False), label)
        if stars.count() <= chunk:
            out = materialize(_contracted(stars.coalesce(1), chunk, ("node", "component"), roots=True), label)
            release(stars)
            return out
    now = materialize(loose.distinct(), label)
    if stars is not None:
        release(stars)
    seen = _signature(now)
    while seen[0]:
        nxt = materialize(_small_star(_large_star(now)), label)
        release(now)
        now, before, seen = nxt, seen, _signature(nxt)
        if seen == before:
            break
    out = _with_roots(now)
    out._scratch_path = now._scratch_path  # for release
    return out


def _with_roots(stars: DataFrame) -> DataFrame:
    roots = stars.select(F.col("b").alias("node")).distinct().withColumn("component", F.col("node"))
    return stars.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots)
