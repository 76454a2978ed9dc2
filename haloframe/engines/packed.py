"""Chunks as NumPy blocks whose cells travel packed: a few rows of positions and values a chunk, not a row a cell.

Every task packs the cells that it reads by the chunks that need them, own cells and ghosts alike; one exchange of the
packed rows by chunk id follows, and each chunk is evaluated as a block. What is shuffled is a position and the values
of each cell, coordinates follow from the chunk.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import product
from math import prod

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from haloframe.engines.block import evaluate
from haloframe.halo import CID
from haloframe.neighborhood import Access, Halo
from haloframe.plans.tiling import BoxPlan
from haloframe.space import GridSpace

#: Cells packed at a time.
PACK_CELLS = 1 << 17


def _tables(batches: Iterator[pa.RecordBatch], cells: int) -> Iterator[pa.Table]:
    held, n = [], 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= cells:
            yield pa.Table.from_batches(held)
            held, n = [], 0
    if n:
        yield pa.Table.from_batches(held)


def _sides(plan: BoxPlan, halo: Halo) -> tuple[tuple[int, ...], tuple[int, ...]]:
    """(shape, strides) of a chunk with its halo."""
    shape = tuple(c + a + b for c, a, b in zip(plan.chunks, halo.lo, halo.hi))
    return shape, tuple(prod(shape[a + 1 :]) for a in range(len(shape)))


def pack(plan: BoxPlan, halo: Halo, n_attrs: int):
    """Cells (coordinates, attributes) to rows (chunk id, positions in the widened chunk, values and validity each)."""
    _, strides = _sides(plan, halo)
    weights = plan.weights()
    moves = [range(-(-(-h // c)), -(-l // c) + 1) for l, h, c in zip(halo.lo, halo.hi, plan.chunks)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank = len(plan.chunks)
        names = [CID, "pos", *[f"{k}{a}" for a in range(n_attrs) for k in ("v", "ok")]]
        for table in _tables(batches, PACK_CELLS):
            coords = [table.column(a).to_numpy() for a in range(rank)]
            own = [x // c for x, c in zip(coords, plan.chunks)]
            values, valid = [], []
            for a in range(n_attrs):
                col = table.column(rank + a)
                valid.append(col.is_valid().to_numpy() if col.null_count else None)
                values.append((col.fill_null(0.0) if col.null_count else col).to_numpy())
            rows: list[tuple] = []
            for move in product(*moves):
                ks = [k + m for k, m in zip(own, move)]
                at = None
                if any(move):
                    ok = np.ones(len(coords[0]), bool)
                    for x, k, m, c, n, lo, hi in zip(coords, ks, move, plan.chunks, plan.counts, halo.lo, halo.hi):
                        if m:
                            ok &= (k >= 0) & (k < n) & (x >= k * c - lo) & (x < (k + 1) * c + hi)
                    at = np.flatnonzero(ok)
                    if not len(at):
                        continue
                take = (lambda x: x) if at is None else (lambda x: x[at])  # noqa: B023
                cid, pos = 0, 0
                for x, k, w, c, lo, s in zip(coords, ks, weights, plan.chunks, halo.lo, strides):
                    k = take(k)
                    cid = cid + k * w
                    pos = pos + (take(x) - k * c + lo) * s
                order = np.argsort(cid, kind="stable")
                cid, pos = cid[order], pos[order].astype("<i8")
                vs = [take(v)[order].astype("<f8") for v in values]
                oks = [None if o is None else take(o)[order] for o in valid]
                cut = np.flatnonzero(np.diff(cid, prepend=cid[0] - 1))
                for i, j in zip(cut.tolist(), np.append(cut[1:], len(cid)).tolist()):
                    rows.append((int(cid[i]), pos[i:j].tobytes(), *[x for v, o in zip(vs, oks) for x in (v[i:j].tobytes(), None if o is None else o[i:j].tobytes())]))
            kinds = [pa.int64(), *[pa.binary()] * (1 + 2 * n_attrs)]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)

    return run


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[tuple]]]:
    now, held = None, []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns)):
            if row[0] != now:
                if held:
                    yield now, held
                now, held = row[0], []
            held.append(row[1:])
    if held:
        yield now, held


def apply(cells: DataFrame, space: GridSpace, access: Access, plan: BoxPlan, halo: Halo, attrs, shrink: bool = False, fn: Callable | None = None) -> DataFrame:
    """Every core cell with the outputs; a task holds one widened chunk at a time."""
    attrs = tuple(attrs)
    names = list(access.outputs) if access.outputs is not None else ["value"]
    schema = pa.schema([*[(d, pa.int64()) for d in space.dims], *[(n, pa.float64()) for n in names]])
    shape, _ = _sides(plan, halo)
    size = prod(shape)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for cid, rows in _chunks(batches):
            first = [cid // w % n * c for w, n, c in zip(plan.weights(), plan.counts, plan.chunks)]
            core = tuple(min(c, n - a) for c, n, a in zip(plan.chunks, space.sizes, first))
            inside = tuple(slice(lo, lo + n) for lo, n in zip(halo.lo, core))
            here = np.zeros(size, bool)
            flat = [(np.zeros(size), np.zeros(size, bool)) for _ in attrs]
            for pos, *columns in rows:
                at = np.frombuffer(pos, "<i8")
                here[at] = True
                for (values, ok), v, o in zip(flat, columns[::2], columns[1::2]):
                    values[at] = np.frombuffer(v, "<f8")
                    ok[at] = True if o is None else np.frombuffer(o, bool)
            mine = np.nonzero(here.reshape(shape)[inside])
            if not len(mine[0]):
                continue
            blocks = {a: (v.reshape(shape), ok.reshape(shape)) for a, (v, ok) in zip(attrs, flat)}
            found = evaluate(blocks, access, halo, core, shrink, fn)
            cols = [pa.array(m + a) for m, a in zip(mine, first)]
            cols += [pa.array(v[mine].astype(float), mask=~ok[mine]) for v, ok in (found[n] for n in names)]
            whole = pa.RecordBatch.from_arrays(cols, schema=schema)
            for at in range(0, whole.num_rows, PACK_CELLS):
                yield whole.slice(at, PACK_CELLS)

    ddl = f"{CID} bigint, pos binary" + "".join(f", v{a} binary, ok{a} binary" for a in range(len(attrs)))
    packed = cells.select(*space.dims, *[F.col(a).cast("double") for a in attrs]).mapInArrow(pack(plan, halo, len(attrs)), ddl)
    out = ", ".join([f"`{d}` bigint" for d in space.dims] + [f"`{n}` double" for n in names])
    return packed.repartition(CID).sortWithinPartitions(CID).mapInArrow(run, out)
