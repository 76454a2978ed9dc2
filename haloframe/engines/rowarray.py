"""Stencils inside an ARRAY column, and over rows of arrays; no cell is ever a row of its own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from haloframe.neighborhood import Access, to_column


def inside(column: Column, access: Access, shape: tuple[int, ...], shrink: bool = False) -> Column:
    """The output array of a stencil over an array that holds ``shape`` in row-major order."""
    (node,) = access.outputs.values()
    strides = []
    for n in reversed(shape):
        strides.append((strides[-1][0] * strides[-1][1] if strides else 1, n))
    strides = [s for s, _ in reversed(strides)]
    cells = strides[0] * shape[0]

    def at(p: Column) -> Column:
        def cell(offset, attr):
            move = sum(o * s for o, s in zip(offset, strides))
            ok = F.lit(True)
            for o, s, n in zip(offset, strides, shape):
                if o:
                    i = F.floor(p / s) % n + o
                    ok = ok & (i >= 0) & (i < n)
            return F.when(ok, F.get(column, p + move))

        return to_column(node, cell, shrink)

    return F.transform(F.sequence(F.lit(0), F.lit(cells - 1)), at)


def over_rows(rows: DataFrame, key: str, array: str, access: Access, width: int, rows_per_chunk: int, out: str = "value") -> DataFrame:
    """A rank-2 stencil whose first axis is the row key and whose second axis is the position in the array.

    Neighbouring rows arrive as whole arrays through RANGE frames inside chunks of keys that are widened by the halo.
    """
    (node,) = access.outputs.values()
    lo, hi = access.halo.lo[0], access.halo.hi[0]
    first = F.floor((F.col(key) - hi) / rows_per_chunk)
    last = F.floor((F.col(key) + lo) / rows_per_chunk)
    wide = rows.select(key, array, F.explode(F.sequence(first, last)).alias("_cid"))
    near = Window.partitionBy("_cid").orderBy(key)
    moves = sorted({o[0] for o in access.offsets})
    names = {m: f"_r{k}" for k, m in enumerate(moves)}
    wide = wide.select(key, "_cid", *[(F.max(array).over(near.rangeBetween(m, m)) if m else F.col(array)).alias(names[m]) for m in moves])
    wide = wide.where(F.col("_cid") == F.floor(F.col(key) / rows_per_chunk))

    def at(p: Column) -> Column:
        def cell(offset, attr):
            i = p + offset[1]
            return F.when((i >= 0) & (i < width), F.get(F.col(names[offset[0]]), i))

        return to_column(node, cell)

    return wide.select(key, F.transform(F.sequence(F.lit(0), F.lit(width - 1)), at).alias(out))
