"""Array files in place: row-major Parquet read run by run, each run widened by its halo, without any shuffle.

``save_row_major`` writes an array sorted by linear position with small row groups, and a manifest of the positions in
each file. The ``chunked_array`` source cuts the positions into runs, deals them out round robin, reads each widened run
from the files that hold it by row-group pruning and evaluates the function on it; neither an exchange nor a join takes
part. A failed task reads its runs again and depends on no other. Files are opened by a filesystem handle of their URI,
so that any shared storage that PyArrow reaches will do; the driver lists neither files nor runs.
"""

from __future__ import annotations

import base64
import json
import pickle
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from haloframe.array import GridArray
from haloframe.neighborhood import discover, to_numpy
from haloframe.plans.tiling import BoxPlan, RunPlan, run_shape
from haloframe.space import GridSpace

#: Bytes of a row group: small enough to prune to a run's halo.
ROW_GROUP = 1 << 20


def save_row_major(arr: GridArray, path: str, order: str = "row", files: int | None = None) -> None:
    """One range exchange; afterwards a chunk of consecutive cells is a contiguous read."""
    lin = arr.df.withColumn("lin", arr.space.linear(order))
    dealt = lin.repartitionByRange(files, "lin") if files else lin.repartitionByRange("lin")
    dealt.sortWithinPartitions("lin").select("lin", *arr.attrs).write.mode("overwrite").option("parquet.block.size", ROW_GROUP).parquet(f"{path}/cells")
    spark = arr.df.sparkSession
    cells = spark.read.parquet(f"{path}/cells").select(F.col("_metadata.file_name").alias("file"), "lin")
    cells.groupBy("file").agg(F.min("lin").alias("first"), F.max("lin").alias("last")).write.mode("overwrite").parquet(f"{path}/manifest")
    meta = json.dumps({"dims": arr.space.dims, "sizes": arr.space.sizes, "attrs": arr.attrs, "order": order})
    spark.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/grid")


def grid_of(spark: SparkSession, path: str) -> tuple[GridSpace, tuple[str, ...], str]:
    meta = json.loads(spark.read.text(f"{path}/grid").first()[0])
    return GridSpace(tuple(meta["dims"]), tuple(meta["sizes"])), tuple(meta["attrs"]), meta["order"]


def open_row_major(spark: SparkSession, path: str) -> GridArray:
    """The saved array as cells, through Spark's own reader."""
    space, attrs, order = grid_of(spark, path)
    cells = spark.read.parquet(f"{path}/cells")
    coords = space.coordinates(F.col("lin"), order)
    return GridArray(cells.select(*[c.alias(d) for c, d in zip(coords, space.dims)], *attrs), space, attrs, "row" if order == "row" else "column", path)


def save_packed(arr: GridArray, path: str, chunks: tuple[int, ...]) -> None:
    """One row per chunk with its cells as an array ordered by position inside the chunk."""
    plan = BoxPlan(arr.space.sizes, tuple(min(c, n) for c, n in zip(chunks, arr.space.sizes)))
    cells = arr.df.select(plan.chunk_id(arr.space.dims).alias("cid"), F.struct(arr.space.linear().alias("lin"), F.col(arr.attrs[0]).alias("v")).alias("cell"))
    cells.groupBy("cid").agg(F.array_sort(F.collect_list("cell")).alias("payload")).write.mode("overwrite").parquet(f"{path}/packed")
    meta = json.dumps({"dims": arr.space.dims, "sizes": arr.space.sizes, "attrs": arr.attrs, "order": "row"})
    arr.df.sparkSession.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/grid")


def open_packed(spark: SparkSession, path: str) -> GridArray:
    space, attrs, order = grid_of(spark, path)
    cells = spark.read.parquet(f"{path}/packed").select(F.inline("payload"))
    coords = space.coordinates(F.col("lin"), order)
    return GridArray(cells.select(*[c.alias(d) for c, d in zip(coords, space.dims)], F.col("v").alias(attrs[0])), space, attrs)


class _Runs(InputPartition):
    """Every ``step``-th run from ``first`` up to ``end``."""

    def __init__(self, first: int, end: int, step: int):
        self.first, self.end, self.step = first, end, step


def _filesystem(path: str):
    """(handle, path there) of a folder given as URI or local path."""
    from pyarrow import fs

    if "://" in path or path.startswith("file:"):
        return fs.FileSystem.from_uri(path if "://" in path else "file://" + path.removeprefix("file:"))
    return fs.LocalFileSystem(), path


class _Files:
    """The array's files by the positions they hold; the last few stay open."""

    def __init__(self, path: str):
        import pyarrow.parquet as pq

        self.fs, self.root = _filesystem(path)
        table = pq.read_table(f"{self.root}/manifest", filesystem=self.fs)
        self.names, self.first, self.last = table.column("file").to_pylist(), table.column("first").to_numpy(), table.column("last").to_numpy()
        self.open: dict = {}

    def read(self, a: int, b: int, columns: list[str]) -> pa.Table | None:
        """Cells at positions [a, b)."""
        import pyarrow.dataset as ds

        parts = []
        for k in np.flatnonzero((self.first < b) & (self.last >= a)).tolist():
            if k not in self.open:
                while len(self.open) >= 8:
                    del self.open[next(iter(self.open))]
                self.open[k] = ds.dataset(f"{self.root}/cells/{self.names[k]}", format="parquet", filesystem=self.fs)
            parts.append(self.open[k].to_table(columns=columns, filter=(ds.field("lin") >= a) & (ds.field("lin") < b)))
        return pa.concat_tables(parts) if parts else None


class ChunkedArraySource(DataSource):
    """``format("chunked_array")``: options path and plan (a pickled description made by ``scan``)."""

    @classmethod
    def name(cls):
        return "chunked_array"

    def schema(self):
        job = pickle.loads(base64.b64decode(self.options["plan"]))
        if job["count"]:
            return "run long, cells long, rows long"
        return ", ".join([f"{d} long" for d in job["space"].dims] + [f"{n} double" for n in job["access"].outputs])

    def reader(self, schema):
        return _Reader(self.options["path"], pickle.loads(base64.b64decode(self.options["plan"])))


class _Reader(DataSourceReader):
    def __init__(self, path: str, job: dict):
        self.path, self.job = path, job

    def partitions(self):
        plan, tasks = self.job["plan"], self.job["tasks"]
        first, end = 0, plan.chunk_count
        if self.job["rows"] is not None:  # runs that can hold an output of the wanted range of the slowest axis
            stride = self.job["space"].strides(self.job["order"])[0]
            if stride == max(self.job["space"].strides(self.job["order"])):
                first, end = self.job["rows"][0] * stride // plan.length, min(end, -(-self.job["rows"][1] * stride // plan.length))
        return [_Runs(first + r, end, tasks) for r in range(max(1, min(tasks, end - first)))]

    def read(self, partition):
        space, access, order = self.job["space"], self.job["access"], self.job["order"]
        attrs, shrink = self.job["attrs"], self.job["shrink"]
        strides = space.strides(order)
        back, ahead = space.reach(access.offsets, order)
        files = _Files(self.path)
        names = [*space.dims, *access.outputs]
        for q in range(partition.first, partition.end, partition.step):
            lo, hi = self.job["plan"].run(q)
            a, b = max(0, lo - back), min(space.cells, hi + ahead)
            table = files.read(a, b, ["lin", *attrs])
            if table is None:
                continue
            if self.job["count"]:
                yield pa.RecordBatch.from_arrays([pa.array([q]), pa.array([hi - lo]), pa.array([table.num_rows])], names=["run", "cells", "rows"])
                continue
            at = table.column("lin").to_numpy() - a
            here = np.zeros(b - a, bool)
            here[at] = True
            blocks = {}
            for name in attrs:
                col = table.column(name)
                values, ok = np.zeros(b - a), np.zeros(b - a, bool)
                values[at] = col.cast(pa.float64()).fill_null(0.0).to_numpy()
                ok[at] = col.is_valid().to_numpy()
                blocks[name] = values, ok
            lin = np.arange(lo, hi)
            coords = [(lin // s) % n for s, n in zip(strides, space.sizes)]

            def view(offset, attr):
                move = space.shifted(offset, order)
                inside = np.ones(hi - lo, bool)  # a linear neighbour across a row's end is none
                for o, c, n in zip(offset, coords, space.sizes):
                    if o:
                        inside &= (c + o >= 0) & (c + o < n)
                pos = np.clip(lin + move - a, 0, b - a - 1)
                values, ok = blocks[attr]
                return values[pos], ok[pos] & inside

            core = here[lo - a : hi - a]
            if self.job["rows"] is not None:
                core = core & (coords[0] >= self.job["rows"][0]) & (coords[0] < self.job["rows"][1])
            cols = [pa.array(c[core]) for c in coords]
            for node in access.outputs.values():
                values, valid = to_numpy(node, view, shrink)
                values, valid = np.broadcast_to(values, core.shape), np.broadcast_to(valid, core.shape)
                cols.append(pa.array(values[core].astype(float), mask=~valid[core]))
            yield pa.RecordBatch.from_arrays(cols, names=names)


def scan(spark: SparkSession, path: str, fn: Callable, *, out: str = "value", mem_cells: int = 1 << 20, tasks: int | None = None, shrink: bool = False, rows: tuple[int, int] | None = None, plan: RunPlan | None = None, count: bool = False) -> DataFrame:
    """``fn`` applied to a saved array in place. ``rows`` limits outputs to a range of the slowest axis: other runs are not
    read. ``plan`` sets the runs. ``count`` gives what each run reads instead: (run, cells, rows with the halo)."""
    space, attrs, order = grid_of(spark, path)
    access = discover(fn, space.rank, attrs, out)
    tasks = tasks or spark.sparkContext.defaultParallelism
    used = tuple(dict.fromkeys(a for _, a in access.cells)) or attrs[:1]
    job = {"space": space, "access": access, "attrs": used, "order": order, "shrink": shrink, "rows": rows, "tasks": tasks, "plan": plan or run_shape(mem_cells, tasks, space.sizes, order), "count": count}
    spark.dataSource.register(ChunkedArraySource)
    encoded = base64.b64encode(pickle.dumps(job)).decode()
    return spark.read.format("chunked_array").option("path", path).option("plan", encoded).load()
