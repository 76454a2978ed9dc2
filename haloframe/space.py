"""Extents of an array and the arithmetic between coordinates and linear positions."""

from __future__ import annotations

from dataclasses import dataclass
from math import prod

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class GridSpace:
    """Named dimensions with sizes; coordinates run from 0 to size - 1 on each."""

    dims: tuple[str, ...]
    sizes: tuple[int, ...]

    def __post_init__(self):
        if len(self.dims) != len(self.sizes) or not self.dims:
            raise ValueError("an array needs as many sizes as dimensions, one at least")
        if self.cells >= 2**63:
            raise OverflowError(f"{self.sizes} has more cells than a BIGINT can count")

    @property
    def rank(self) -> int:
        return len(self.dims)

    @property
    def cells(self) -> int:
        return prod(self.sizes)

    def strides(self, order: str = "row") -> tuple[int, ...]:
        """Linear distance of neighbours along each axis; the last axis is fastest in row order, the first in column order."""
        s = self.sizes
        return tuple(prod(s[a + 1 :]) for a in range(self.rank)) if order == "row" else tuple(prod(s[:a]) for a in range(self.rank))

    def linear(self, order: str = "row") -> Column:
        return linear(self.dims, self.strides(order))

    def coordinates(self, lin: Column, order: str = "row") -> list[Column]:
        return [F.floor(lin / s).cast("long") % n if s > 1 else lin % n for s, n in zip(self.strides(order), self.sizes)]

    def shifted(self, offset: tuple[int, ...], order: str = "row") -> int:
        """What a relative offset adds to the linear position."""
        return sum(d * s for d, s in zip(offset, self.strides(order)))

    def reach(self, offsets, order: str = "row") -> tuple[int, int]:
        """How far a stencil reaches back and ahead in linear positions."""
        moves = [self.shifted(o, order) for o in offsets] or [0]
        return max(0, -min(moves)), max(0, max(moves))


def linear(dims, strides, shift=None) -> Column:
    """Weighted sum of coordinate columns, each moved by ``shift`` first."""
    shift = shift or [0] * len(dims)
    out = F.lit(0).cast("long")
    for d, s, h in zip(dims, strides, shift):
        out = out + (F.col(d) + F.lit(h).cast("long")) * F.lit(s).cast("long")
    return out
