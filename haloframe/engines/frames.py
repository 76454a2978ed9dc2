"""Neighbours as RANGE frames of one window over a halo-padded linear index: one exchange, one sort, one window."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from haloframe.halo import CID, GHOST, extend
from haloframe.neighborhood import Access, to_column
from haloframe.space import GridSpace, linear


def apply(cells: DataFrame, space: GridSpace, access: Access, plan, halo, shrink: bool = False) -> DataFrame:
    """Every core cell with the outputs. Absent neighbours are null, also across row ends, since the index leaves gaps."""
    return evaluate_extended(extend(cells, space, plan, halo), space, access, halo, shrink)


def evaluate_extended(wide: DataFrame, space: GridSpace, access: Access, halo, shrink: bool = False) -> DataFrame:
    """The outputs of the core rows of cells that carry chunk ids and ghost flags already."""
    lo = halo.lo
    sizes = [n + a + b for n, a, b in zip(space.sizes, halo.lo, halo.hi)]
    strides = GridSpace(space.dims, tuple(sizes)).strides()
    wide = wide.withColumn("_plin", linear(space.dims, strides, lo))
    by_chunk = Window.partitionBy(CID).orderBy("_plin")

    def cell(offset, attr):
        move = sum(o * s for o, s in zip(offset, strides))
        return F.max(attr).over(by_chunk.rangeBetween(move, move)) if move else F.col(attr)

    outputs = {k: to_column(n, cell, shrink) for k, n in access.outputs.items()}
    return wide.select(*space.dims, GHOST, *[v.alias(k) for k, v in outputs.items()]).where(~F.col(GHOST)).drop(GHOST)


def along_axis(cells: DataFrame, space: GridSpace, access: Access, axis: int, shrink: bool = False) -> DataFrame:
    """Offsets on one axis only: a window per line of the other axes, no halo at all."""
    others = [d for a, d in enumerate(space.dims) if a != axis]
    line = Window.partitionBy(*others).orderBy(space.dims[axis])

    def cell(offset, attr):
        k = offset[axis]
        return F.max(attr).over(line.rangeBetween(k, k)) if k else F.col(attr)

    return cells.select(*space.dims, *[to_column(n, cell, shrink).alias(k) for k, n in access.outputs.items()])


def pointwise(cells: DataFrame, space: GridSpace, access: Access, shrink: bool = False) -> DataFrame:
    """A stencil of one cell is a projection."""
    return cells.select(*space.dims, *[to_column(n, lambda o, a: F.col(a), shrink).alias(k) for k, n in access.outputs.items()])
