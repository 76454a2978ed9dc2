"""Chunks as NumPy blocks: the function runs once a chunk, each neighbour being a shifted view."""

from __future__ import annotations

from collections.abc import Callable
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from haloframe.halo import CID, GHOST, extend
from haloframe.neighborhood import Access, Halo, HaloOverrun, Probe, to_numpy
from haloframe.space import GridSpace


def evaluate(blocks: dict[str, tuple[np.ndarray, np.ndarray]], access: Access, halo: Halo, core: tuple[int, ...], shrink: bool, fn: Callable | None = None) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Outputs on the core of a widened block; ``blocks`` maps attributes to (values, valid) with the halo around."""

    def view(offset, attr):
        for o, lo, hi in zip(offset, halo.lo, halo.hi):
            if o < -lo or o > hi:
                raise HaloOverrun(f"offset {offset} reaches beyond the halo {halo.lo}, {halo.hi}")
        cut = tuple(slice(lo + o, lo + o + n) for o, lo, n in zip(offset, halo.lo, core))
        values, valid = blocks[attr]
        return values[cut], valid[cut]

    if access.outputs is not None:
        out = {}
        for name, node in access.outputs.items():
            values, valid = to_numpy(node, view, shrink)
            out[name] = np.broadcast_to(values, core), np.broadcast_to(valid, core)
        return out
    return _cell_by_cell(fn, view, tuple(blocks), core)


def _cell_by_cell(fn, view, attrs, core) -> dict:
    """For functions that cannot be traced: one Python call a cell; slow, and null where a neighbour is absent."""
    cache: dict = {}
    values, valid = np.zeros(core), np.zeros(core, bool)

    class Absent(Exception):
        pass

    for at in product(*map(range, core)):

        def read(offset, attr):
            if (offset, attr) not in cache:
                cache[offset, attr] = view(offset, attr)
            v, ok = cache[offset, attr]
            if not ok[at]:
                raise Absent
            return float(v[at])

        try:
            values[at] = fn(Probe(len(core), attrs, read))
            valid[at] = True
        except Absent:
            pass
    return {"value": (values, valid)}


def apply(cells: DataFrame, space: GridSpace, access: Access, plan, halo: Halo, attrs, shrink: bool = False, fn: Callable | None = None, outputs=None) -> DataFrame:
    """One exchange by chunk id, then one Arrow group a chunk; a group is at most the chunk and its halo."""
    wide = extend(cells, space, plan, halo).select(*space.dims, CID, GHOST, *[F.col(a).cast("double") for a in attrs])
    names = list(access.outputs) if access.outputs is not None else ["value"]
    schema = pa.schema([*[(d, pa.int64()) for d in space.dims], *[(n, pa.float64()) for n in names]])

    def run(table: pa.Table) -> pa.Table:
        coords = [table.column(d).to_numpy() for d in space.dims]
        ghost = table.column(GHOST).to_numpy(zero_copy_only=False)
        if ghost.all():
            return schema.empty_table()
        lo = [int(c[~ghost].min()) for c in coords]
        core = tuple(int(c[~ghost].max()) - a + 1 for c, a in zip(coords, lo))
        shape = tuple(n + a + b for n, a, b in zip(core, halo.lo, halo.hi))
        at = tuple(c - a + h for c, a, h in zip(coords, lo, halo.lo))
        inside = np.ones(len(ghost), bool)
        for p, n in zip(at, shape):
            inside &= (p >= 0) & (p < n)
        at = tuple(p[inside] for p in at)
        blocks = {}
        for a in attrs:
            col = table.column(a)
            present = np.zeros(shape, bool)
            present[at] = col.is_valid().to_numpy(zero_copy_only=False)[inside]
            values = np.zeros(shape)
            values[at] = np.nan_to_num(col.fill_null(0.0).to_numpy(), nan=np.nan)[inside]
            blocks[a] = values, present
        found = evaluate(blocks, access, halo, core, shrink, fn)
        mine = tuple(c[~ghost] - a for c, a in zip(coords, lo))
        cols = [pa.array(c[~ghost]) for c in coords]
        cols += [pa.array(v[mine].astype(float), mask=~ok[mine]) for v, ok in (found[n] for n in names)]
        return pa.table(cols, schema=schema)

    ddl = ", ".join([f"`{d}` bigint" for d in space.dims] + [f"`{n}` double" for n in names])
    return wide.groupBy(CID).applyInArrow(run, ddl)
