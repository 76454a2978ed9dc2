"""Chunk plans: boxes, runs of consecutive cells, slabs, and the choice among them."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product
from math import ceil, prod

from pyspark.sql import Column
from pyspark.sql import functions as F

from haloframe.space import GridSpace


def cells_per_chunk(mem_cells: int, tasks: int, sizes: tuple[int, ...]) -> int:
    """What memory allows and what gives every task a chunk, whichever is less."""
    return max(1, min(mem_cells, prod(sizes) // max(1, tasks)))


@dataclass(frozen=True)
class BoxPlan:
    """Boxes of one shape; ids follow row-major order of the boxes' own coordinates."""

    sizes: tuple[int, ...]
    chunks: tuple[int, ...]

    def __post_init__(self):
        if any(c < 1 for c in self.chunks) or len(self.chunks) != len(self.sizes):
            raise ValueError(f"chunks {self.chunks} do not fit an array of {self.sizes}")

    @property
    def counts(self) -> tuple[int, ...]:
        return tuple(ceil(n / c) for n, c in zip(self.sizes, self.chunks))

    @property
    def chunk_count(self) -> int:
        return prod(self.counts)

    @property
    def chunk_cells(self) -> int:
        return prod(self.chunks)

    def weights(self) -> tuple[int, ...]:
        return tuple(prod(self.counts[a + 1 :]) for a in range(len(self.counts)))

    def chunk_id(self, dims) -> Column:
        out = F.lit(0).cast("long")
        for d, c, w in zip(dims, self.chunks, self.weights()):
            out = out + F.floor(F.col(d) / c).cast("long") * F.lit(w).cast("long")
        return out

    def chunk_box(self, cid: int) -> tuple[tuple[int, ...], tuple[int, ...]]:
        """(lower corner, upper corner) of a chunk, the upper one excluded."""
        k = [cid // w % n for w, n in zip(self.weights(), self.counts)]
        lo = tuple(a * c for a, c in zip(k, self.chunks))
        return lo, tuple(min(n, a + c) for n, a, c in zip(self.sizes, lo, self.chunks))

    def boxes(self):
        return (self.chunk_box(i) for i in range(self.chunk_count))


@dataclass(frozen=True)
class RunPlan:
    """Runs of ``length`` consecutive linear positions; ``digits`` write the length in the array's mixed radix."""

    sizes: tuple[int, ...]
    length: int
    digits: tuple[int, ...]
    order: str = "row"

    @property
    def chunk_cells(self) -> int:
        return self.length

    @property
    def chunk_count(self) -> int:
        return ceil(prod(self.sizes) / self.length)

    def run(self, q: int) -> tuple[int, int]:
        return q * self.length, min(prod(self.sizes), (q + 1) * self.length)

    def chunk_id(self, dims) -> Column:
        return F.floor(GridSpace(tuple(dims), self.sizes).linear(self.order) / self.length).cast("long")


def assign(cid, tasks: int):
    """Round robin: task r takes chunks r, r + tasks, ..."""
    return F.pmod(cid, F.lit(tasks)) if isinstance(cid, Column) else cid % tasks


def _root(s: int, d: int) -> int:
    w = max(1, round(s ** (1 / d)))
    return min((w + k for k in (-1, 0, 1) if w + k >= 1), key=lambda x: (abs(s - x**d), x))


def cube_shape(mem_cells: int, tasks: int, sizes: tuple[int, ...], rule: str = "balanced") -> BoxPlan:
    """A cube whose volume is nearest to the cells a chunk may have.

    ``nearest`` may exceed memory or an axis; ``fit`` stays within memory; ``balanced`` also clips the side to short
    axes and gives what they leave to the others.
    """
    s, d = cells_per_chunk(mem_cells, tasks, sizes), len(sizes)
    if rule == "nearest":
        return BoxPlan(tuple(sizes), (_root(s, d),) * d)
    if rule == "fit":
        w = _root(s, d)
        while w > 1 and w**d > s:
            w -= 1
        return BoxPlan(tuple(sizes), (w,) * d)
    left, out = s, {}
    for k, a in enumerate(sorted(range(d), key=lambda a: sizes[a])):
        rest = d - k
        w = int(left ** (1 / rest) + 1e-9)
        while (w + 1) ** rest <= left:
            w += 1
        out[a] = max(1, min(sizes[a], w))
        left = max(1, left // out[a])
    return BoxPlan(tuple(sizes), tuple(out[a] for a in range(d)))


def run_shape(mem_cells: int, tasks: int, sizes: tuple[int, ...], order: str = "row") -> RunPlan:
    """A run of consecutive cells for a known layout."""
    s = cells_per_chunk(mem_cells, tasks, sizes)
    space = GridSpace(tuple(map(str, range(len(sizes)))), tuple(sizes))
    left, digits = s, [0] * len(sizes)
    strides = space.strides(order)
    for a in sorted(range(len(sizes)), key=lambda a: -strides[a]):
        digits[a], left = divmod(left, strides[a])
    return RunPlan(tuple(sizes), s, tuple(digits), order)


def slab_shape(mem_cells: int, tasks: int, sizes: tuple[int, ...]) -> BoxPlan:
    """Whole rows: only the slowest axis is cut."""
    rows = max(1, cells_per_chunk(mem_cells, tasks, sizes) // prod(sizes[1:]))
    return BoxPlan(tuple(sizes), (min(sizes[0], rows), *sizes[1:]))


def choose(mem_cells: int, tasks: int, sizes: tuple[int, ...], layout: str | None = None, delta: int = 1, alpha: float = 1.0, beta: float = 0.0):
    """Unknown layout: a cube. ``row`` or ``column``: a run. ``cost``: the cheapest box by the read model."""
    if layout in ("row", "column"):
        return run_shape(mem_cells, tasks, sizes, "row" if layout == "row" else "col")
    if layout == "cost":
        from haloframe.plans.cost import best_shape

        return BoxPlan(tuple(sizes), best_shape(sizes, mem_cells, tasks, delta, alpha, beta)[0])
    return cube_shape(mem_cells, tasks, sizes)


def intersecting(plan: BoxPlan, cid: int, lo, hi) -> list[int]:
    """Chunks other than ``cid`` that its widened box touches."""
    a, b = plan.chunk_box(cid)
    spans = [range(max(0, (x - l) // c), min(n - 1, (y + h - 1) // c) + 1) for x, y, l, h, c, n in zip(a, b, lo, hi, plan.chunks, plan.counts)]
    out = [sum(k * w for k, w in zip(ks, plan.weights())) for ks in product(*spans)]
    return [c for c in out if c != cid]
