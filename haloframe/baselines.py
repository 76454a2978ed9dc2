"""The approaches the method is compared with."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from haloframe.array import GridArray
from haloframe.halo import CID, GHOST, on_demand
from haloframe.neighborhood import discover, to_column, to_numpy
from haloframe.plans.tiling import BoxPlan


#: Coordinates and values that the copies of a broadcast self-join may hold together: the driver builds all their tables.
BROADCAST_VALUES = 1 << 22


def self_join(arr: GridArray, fn: Callable, hint: str | None = None, out: str = "value") -> DataFrame:
    """One equi-join with a shifted copy of the array per neighbour.

    ``broadcast`` holds for copies of up to ``BROADCAST_VALUES``, counted where the extents exceed it; larger ones are shuffled.
    """
    access = discover(fn, arr.space.rank, arr.attrs, out)
    dims = arr.space.dims
    joined = arr.df
    if hint == "broadcast":
        most = BROADCAST_VALUES // (sum(map(any, access.offsets)) * (len(dims) + len(arr.attrs)) or 1)
        if arr.space.cells > most and arr.df.count() > most:
            hint = "merge"
    for k, o in enumerate(access.offsets):
        if any(o):
            moved = arr.df.select(*[(F.col(d) - s).alias(d) for d, s in zip(dims, o)], *[F.col(a).alias(f"_{k}_{a}") for a in arr.attrs])
            joined = joined.join(moved.hint(hint) if hint else moved, list(dims), "left")
    at = {o: k for k, o in enumerate(access.offsets)}

    def cell(o, a):
        return F.col(f"_{at[o]}_{a}") if any(o) else F.col(a)

    return joined.select(*dims, *[to_column(n, cell).alias(name) for name, n in access.outputs.items()])


def replicated(arr: GridArray, fn: Callable) -> DataFrame:
    """Every cell once per output cell that reads it, tagged with the part it plays there."""
    access = discover(fn, arr.space.rank, arr.attrs)
    dims = arr.space.dims
    parts = [F.struct(F.lit(k).alias("part"), *[(F.col(d) - s).alias(d) for d, s in zip(dims, o)]) for k, o in enumerate(access.offsets)]
    sent = arr.df.select(*arr.attrs, F.explode(F.array(*parts)).alias("_to")).select("_to.*", *arr.attrs)
    for d, n in zip(dims, arr.space.sizes):
        sent = sent.where((F.col(d) >= 0) & (F.col(d) < n))
    return sent


def replicate_reduce(arr: GridArray, fn: Callable, out: str = "value") -> DataFrame:
    """Flat map, then reduce by output cell: as many shuffled rows as cells times neighbours."""
    access = discover(fn, arr.space.rank, arr.attrs, out)
    at = {o: k for k, o in enumerate(access.offsets)}
    centre = at.get((0,) * arr.space.rank)
    sent = replicated(arr, fn)

    def cell(o, a):
        return F.max(F.when(F.col("part") == at[o], F.col(a)))

    outputs = [to_column(n, cell).alias(name) for name, n in access.outputs.items()]
    present = F.max((F.col("part") == centre).cast("int")) if centre is not None else F.lit(1)
    reduced = sent.groupBy(*arr.space.dims).agg(*outputs, present.alias("_here"))
    if centre is None:  # outputs exist where the array has a cell
        return reduced.drop("_here").join(arr.df.select(*arr.space.dims), list(arr.space.dims), "right")
    return reduced.where("_here = 1").drop("_here")


def replicate_reduce_rdd(arr: GridArray, fn: Callable) -> DataFrame:
    """The same in the RDD API, with Python objects for keys and values: the literal form of the comparison."""
    access = discover(fn, arr.space.rank, arr.attrs)
    (node,) = access.outputs.values()
    offsets, attr, rank, sizes = access.offsets, arr.attrs[0], arr.space.rank, arr.space.sizes
    zero = (0,) * rank

    def spread(row):
        i, v = tuple(row[:rank]), row[rank]
        for o in offsets:
            to = tuple(a - b for a, b in zip(i, o))
            if all(0 <= t < n for t, n in zip(to, sizes)):
                yield to, {o: v}

    def finish(kv):
        i, found = kv
        if zero in offsets and zero not in found:
            return []
        value, ok = to_numpy(node, lambda o, a: (np.float64(found.get(o) or 0.0), np.bool_(found.get(o) is not None)))
        return [(*i, float(value) if ok else None)]

    rows = arr.df.select(*arr.space.dims, F.col(attr).cast("double")).rdd.flatMap(spread).reduceByKey(lambda a, b: a | b).flatMap(finish)
    ddl = ", ".join(f"{d} long" for d in arr.space.dims) + ", value double"
    return arr.df.sparkSession.createDataFrame(rows, ddl)


def self_join_inputs(arr: GridArray, fn: Callable) -> DataFrame:
    """The rows that enter the joins of :func:`self_join`, one side after the other."""
    out = arr.df.select(*arr.space.dims)
    for o in discover(fn, arr.space.rank, arr.attrs).offsets:
        if any(o):
            out = out.unionByName(arr.df.select(*[(F.col(d) - s).alias(d) for d, s in zip(arr.space.dims, o)]))
    return out


def manual_map(arr: GridArray, fn: Callable, rows: int) -> DataFrame:
    """A map-only program as a user would write it: slabs of the first axis with a copy of their edge rows, dealt out by
    hand, then one pass over sorted partitions in ``mapInArrow`` that looks every neighbour up by binary search."""
    access = discover(fn, arr.space.rank, arr.attrs)
    dims, sizes, attrs, head = arr.space.dims, arr.space.sizes, arr.attrs, arr.space.dims[0]
    above, below = access.halo.hi[0], access.halo.lo[0]
    last_slab = (sizes[0] - 1) // rows
    slabs = F.sequence(F.greatest(F.floor((F.col(head) - above) / rows), F.lit(0)), F.least(F.floor((F.col(head) + below) / rows), F.lit(last_slab)))
    sent = arr.df.select(F.explode(slabs).alias("slab"), *dims, *[F.col(a).cast("double") for a in attrs])
    sent = sent.repartition("slab").sortWithinPartitions("slab", *dims)
    strides = arr.space.strides()
    names = list(access.outputs)

    def finish(slab: int, table: pa.Table) -> pa.RecordBatch:
        coords = [table.column(d).to_numpy() for d in dims]
        position = sum(x * s for x, s in zip(coords, strides))
        own = np.flatnonzero(coords[0] // rows == slab)

        def neighbour(offset, attr):
            inside = np.ones(len(own), bool)
            for x, o, n in zip(coords, offset, sizes):
                inside &= (x[own] + o >= 0) & (x[own] + o < n)
            wanted = position[own] + sum(o * s for o, s in zip(offset, strides))
            at = np.minimum(np.searchsorted(position, wanted), len(position) - 1)
            column = table.column(attr)
            return column.fill_null(0.0).to_numpy()[at], inside & (position[at] == wanted) & column.is_valid().to_numpy()[at]

        cols = [pa.array(x[own]) for x in coords]
        for name in names:
            values, valid = to_numpy(access.outputs[name], neighbour)
            cols.append(pa.array(np.broadcast_to(values, own.shape).astype(float), mask=~np.broadcast_to(valid, own.shape)))
        return pa.RecordBatch.from_arrays(cols, names=[*dims, *names])

    def program(batches):
        now, held = None, []
        for batch in batches:
            slabs_here = batch.column(0).to_numpy()
            cut = [0, *(np.flatnonzero(np.diff(slabs_here)) + 1).tolist(), batch.num_rows]
            for a, b in zip(cut, cut[1:]):
                if a < b:
                    if held and slabs_here[a] != now:
                        yield finish(now, pa.Table.from_batches(held))
                        held = []
                    now = int(slabs_here[a])
                    held.append(batch.slice(a, b - a))
        if held:
            yield finish(now, pa.Table.from_batches(held))

    return sent.mapInArrow(program, ", ".join([f"{d} long" for d in dims] + [f"{n} double" for n in names]))


def window_op(arr: GridArray, shape: tuple[int, ...], agg: str = "mean", sharing: bool = True, partitions: int | None = None) -> DataFrame:
    """A rectangular window with one aggregate, as array systems offer it; the window leads from its first cell.

    Shared: a running window along each axis in turn. Not shared: every output gathers its own box. ``partitions=1``
    is the form that runs on a single core.
    """
    if agg not in ("mean", "sum"):
        raise ValueError("window operators here take one uniform aggregate: mean or sum")
    dims, attr = arr.space.dims, arr.attrs[0]
    df = arr.df.coalesce(partitions) if partitions else arr.df
    total = 1
    for n in shape:
        total *= n
    if sharing:
        df = df.withColumns({"_s": F.col(attr).cast("double"), "_n": F.lit(1)})
        for d, n in reversed(list(zip(dims, shape))):
            w = Window.partitionBy(*[x for x in dims if x != d]).orderBy(d).rangeBetween(0, n - 1)
            df = df.withColumns({"_s": F.sum("_s").over(w), "_n": F.sum("_n").over(w)})
    else:
        boxes = [F.sequence(F.greatest(F.col(d) - (n - 1), F.lit(0)), F.col(d)) for d, n in zip(dims, shape)]
        for k, b in enumerate(boxes):
            df = df.withColumn(f"_o{k}", F.explode(b))
        df = df.groupBy(*[F.col(f"_o{k}").alias(d) for k, d in enumerate(dims)]).agg(F.sum(F.col(attr).cast("double")).alias("_s"), F.count(F.lit(1)).alias("_n"))
    value = F.when(F.col("_n") == total, F.col("_s") / float(total) if agg == "mean" else F.col("_s"))
    return df.select(*dims, value.alias("value"))


def gla(arr: GridArray, init, accumulate, merge_columns: dict[str, str], finish, chunk_rows: int = 4096) -> DataFrame:
    """A hand-written aggregate: ``accumulate(state, coords, values)`` on batches, merged by sum, max or min, then finished.

    ``init()`` makes a state: a dict from output coordinates to a tuple of partial values, in the order of
    ``merge_columns`` {name: function}; ``finish`` turns the merged columns into the result column.
    """
    dims, attr = arr.space.dims, arr.attrs[0]
    names = list(merge_columns)
    schema = pa.schema([*[(d, pa.int64()) for d in dims], *[(n, pa.float64()) for n in names]])

    def partial(batches):
        for batch in batches:
            for first in range(0, batch.num_rows, chunk_rows):
                part = batch.slice(first, chunk_rows)
                state = init()
                accumulate(state, [part.column(k).to_numpy() for k in range(len(dims))], part.column(len(dims)).to_numpy())
                rows = [(*k, *v) for k, v in state.items()]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), schema)], schema=schema)

    ddl = ", ".join([f"{d} long" for d in dims] + [f"{n} double" for n in names])
    partials = arr.df.select(*dims, F.col(attr).cast("double")).mapInArrow(partial, ddl)
    merged = partials.groupBy(*dims).agg(*[getattr(F, f)(n).alias(n) for n, f in merge_columns.items()])
    return merged.select(*dims, finish(*[F.col(n) for n in names]).alias("value"))


def gla_window_mean(arr: GridArray, shape: tuple[int, ...]) -> DataFrame:
    """The window mean written by hand as such an aggregate."""
    sizes = arr.space.sizes
    total = float(np.prod(shape))
    offsets = list(np.ndindex(*shape))

    def accumulate(state, coords, values):
        for o in offsets:
            to = [c - k for c, k in zip(coords, o)]
            ok = np.ones(len(values), bool)
            for t in to:
                ok &= t >= 0
            for key, v in zip(zip(*(t[ok].tolist() for t in to)), values[ok].tolist()):
                s, n = state.get(key, (0.0, 0.0))
                state[key] = s + v, n + 1

    out = gla(arr, dict, accumulate, {"s": "sum", "n": "sum"}, lambda s, n: F.when(n == total, s / total))
    for d, n in zip(arr.space.dims, sizes):
        out = out.where(F.col(d) < n)
    return out


def on_demand_apply(arr: GridArray, fn: Callable, plan: BoxPlan) -> tuple[DataFrame, DataFrame]:
    """(result, rows loaded) when every chunk loads its neighbouring chunks whole."""
    access = discover(fn, arr.space.rank, arr.attrs)
    loaded = on_demand(arr.df, arr.space, plan, access.halo)
    lo, hi = access.halo.lo, access.halo.hi
    near = ~F.col(GHOST)
    inside = F.lit(True)
    for d, c, n, w, l, h in zip(arr.space.dims, plan.chunks, plan.counts, plan.weights(), lo, hi):
        k = F.floor(F.col(CID) / w).cast("long") % n
        inside = inside & (F.col(d) >= k * c - l) & (F.col(d) < (k + 1) * c + h)
    useful = loaded.where(near | inside)
    from haloframe.engines import frames

    return frames.evaluate_extended(useful, arr.space, access, access.halo), loaded
