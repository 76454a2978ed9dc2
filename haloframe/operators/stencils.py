"""The operators of the experiments, as functions for ``GridArray.apply``."""

from __future__ import annotations

import random
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from haloframe.array import GridArray
from haloframe.neighborhood import Neighborhood, box


def _unit(rank: int, axis: int, step: int) -> tuple[int, ...]:
    return tuple(step if a == axis else 0 for a in range(rank))


def moving_average(rank: int, axis: int, before: int, after: int = 0, weights=None, denominator: str = "count", attr: str | None = None) -> Callable:
    """Weighted sum over before + after + 1 cells of one axis, over their count or over the weights' sum."""
    offsets = [_unit(rank, axis, k) for k in range(-before, after + 1)]

    def fn(s: Neighborhood):
        if weights is None:
            return s.mean(offsets, attr=attr)
        total = None
        for o, w in zip(offsets, weights):
            term = s(*o, attr=attr) * w
            total = term if total is None else total + term
        return total / (float(len(offsets)) if denominator == "count" else float(sum(weights)))

    return fn


def vorticity(u: str, v: str, dx: float = 1.0, dy: float = 1.0, form: str = "printed") -> Callable:
    """Central differences of two components; ``printed`` adds them as given, ``curl`` is the usual difference."""

    def fn(s: Neighborhood):
        if form == "printed":
            return (s(0, 1, attr=u) - s(0, -1, attr=u)) / (2 * dx) + (s(1, 0, attr=v) - s(-1, 0, attr=v)) / (2 * dy)
        return (s(0, 1, attr=v) - s(0, -1, attr=v)) / (2 * dx) - (s(1, 0, attr=u) - s(-1, 0, attr=u)) / (2 * dy)

    return fn


def central_difference(rank: int, axis: int, h: float = 1.0, attr: str | None = None) -> Callable:
    return lambda s: (s(*_unit(rank, axis, 1), attr=attr) - s(*_unit(rank, axis, -1), attr=attr)) / (2 * h)


def laplacian(rank: int, attr: str | None = None) -> Callable:
    """2 d times the centre less the 2 d face neighbours."""

    def fn(s: Neighborhood):
        out = s(*s.centre, attr=attr) * float(2 * rank)
        for a in range(rank):
            out = out - s(*_unit(rank, a, -1), attr=attr) - s(*_unit(rank, a, 1), attr=attr)
        return out

    return fn


def poisson(rank: int, form: str = "symmetric", attr: str | None = None) -> Callable:
    """``symmetric`` reads each face neighbour once; ``printed`` reads the first axis's lower one twice and the second axis's lower one never."""
    if form == "symmetric":
        return laplacian(rank, attr)

    def fn(s: Neighborhood):
        steps = [_unit(rank, a, k) for a in range(rank) for k in (-1, 1)]
        steps[2] = _unit(rank, 0, -1)
        out = s(*s.centre, attr=attr) * float(2 * rank)
        for o in steps:
            out = out - s(*o, attr=attr)
        return out

    return fn


def window_mean(shape: tuple[int, ...], anchor: str = "leading") -> Callable:
    start = {"leading": lambda n: 0, "trailing": lambda n: 1 - n, "centre": lambda n: -(n // 2)}[anchor]
    offsets = box(*[range(start(n), start(n) + n) for n in shape])
    return lambda s: s.mean(offsets)


def cross_mean(s: Neighborhood):
    """Mean of the four face neighbours, the centre left out."""
    return (s(-1, 0) + s(1, 0) + s(0, -1) + s(0, 1)) / 4.0


def trilinear(fx: float, fy: float, fz: float, attr: str | None = None) -> Callable:
    """One particle a cell at fixed fractions: eight corners weighted by the product of nearness on each axis."""

    def fn(s: Neighborhood):
        out = None
        for o in box((0, 1), (0, 1), (0, 1)):
            w = 1.0
            for k, f in zip(o, (fx, fy, fz)):
                w = w * (f if k else 1 - f)
            term = s(*o, attr=attr) * w
            out = term if out is None else out + term
        return out

    return fn


def trilinear_at(mesh: GridArray, particles: DataFrame, x: str = "x", y: str = "y", z: str = "z", key: str = "id") -> DataFrame:
    """Free particles: each meets the eight mesh points around it by an equi-join on their coordinates.

    Both sides are shuffled: each is several times the table it is opened from, by whose size Spark would broadcast it.
    """
    a, b, c = mesh.space.dims
    corners = F.array(*[F.struct(*[F.lit(k).alias(n) for k, n in zip(o, "pqr")]) for o in box((0, 1), (0, 1), (0, 1))])
    near = particles.select(key, *[F.floor(p).cast("long").alias(f"_{d}") for p, d in ((x, a), (y, b), (z, c))], x, y, z).withColumn("_k", F.explode(corners))
    near = near.select(key, x, y, z, *[(F.col(f"_{d}") + F.col(f"_k.{n}")).alias(d) for d, n in zip((a, b, c), "pqr")], "_k")
    weight = F.lit(1.0)
    for p, n in ((x, "p"), (y, "q"), (z, "r")):
        f = F.col(p) - F.floor(p)
        weight = weight * F.when(F.col(f"_k.{n}") == 1, f).otherwise(F.lit(1.0) - f)
    met = near.join(mesh.df.hint("merge"), [a, b, c]).select(key, (weight * F.col(mesh.attrs[0])).alias("term"), "_k")
    parts = [F.max(F.when((F.col("_k.p") == o[0]) & (F.col("_k.q") == o[1]) & (F.col("_k.r") == o[2]), F.col("term"))) for o in box((0, 1), (0, 1), (0, 1))]
    total = parts[0]
    for p in parts[1:]:
        total = total + p
    return met.groupBy(key).agg(total.alias("value"))


def peaks(arr: GridArray, threshold: float | None = None, k: int | None = None) -> DataFrame:
    """Cells whose gradient is no smaller than at any face neighbour; the k largest, ties by coordinates."""
    rank = arr.space.rank
    gradient = arr.apply(laplacian(rank))
    faces = [_unit(rank, a, s) for a in range(rank) for s in (-1, 1)]
    compared = gradient.apply(lambda s: {"value": s(*s.centre), "around": s.max(faces)}, boundary="shrink")
    found = compared.df.where(F.col("value").isNotNull() & (F.col("around").isNull() | (F.col("value") >= F.col("around"))))
    if threshold is not None:
        found = found.where(F.col("value") >= threshold)
    found = found.select(*arr.space.dims, "value")
    return found.orderBy(F.col("value").desc(), *arr.space.dims).limit(k) if k else found


def k_offsets(k: int, rank: int, seed: int = 7, reach: int = 8) -> list[tuple[int, ...]]:
    """k offsets: the cell and its face neighbours first, then random ones."""
    rng = random.Random(seed)
    offsets = [_unit(rank, 0, 0)] + [_unit(rank, a, s) for a in range(rank) for s in (-1, 1)]
    while len(offsets) < k:
        o = tuple(rng.randint(-reach, reach) for _ in range(rank))
        if o not in offsets:
            offsets.append(o)
    return offsets[:k]


def k_point(k: int, rank: int, seed: int = 7, reach: int = 8) -> Callable:
    """A sum over the cells of :func:`k_offsets`."""
    offsets = k_offsets(k, rank, seed, reach)
    return lambda s: s.sum(offsets)
