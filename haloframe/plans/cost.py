"""Closed forms and exact counts of what a chunk plan reads."""

from __future__ import annotations

from itertools import product
from math import ceil, prod, sqrt

from haloframe.plans.tiling import BoxPlan


def ghost_faces(sizes, chunks, delta) -> int:
    """Halo cells of all chunks by the closed form over cut faces (corners not counted, clipping not either)."""
    n = prod(sizes)
    return sum(2 * delta * (ceil(s / c) - 1) * (n // s) for s, c in zip(sizes, chunks))


def ghost_exact(sizes, plan: BoxPlan, lo, hi, kind: str = "box") -> int:
    """Halo cells really there: ``faces`` without corners, ``box`` with them; both clipped at the array's edges."""
    core = [[min(n, (k + 1) * c) - k * c for k in range(m)] for n, c, m in zip(sizes, plan.chunks, plan.counts)]
    wide = [[min(n, (k + 1) * c + h) - max(0, k * c - l) for k in range(m)] for n, c, m, l, h in zip(sizes, plan.chunks, plan.counts, lo, hi)]
    if kind == "box":
        return prod(map(sum, wide)) - prod(sizes)
    return sum((sum(w) - sum(c)) * prod(s for b, s in enumerate(sizes) if b != a) for a, (w, c) in enumerate(zip(wide, core)))


def chunk_cells(chunks) -> int:
    return prod(chunks)


def chunk_count(sizes, chunks) -> int:
    return prod(ceil(n / c) for n, c in zip(sizes, chunks))


def extended_cells(sizes, chunks, delta) -> float:
    """Cells of an average chunk with its halo."""
    return chunk_cells(chunks) + ghost_faces(sizes, chunks, delta) / chunk_count(sizes, chunks)


def chunk_read_time(cells: float, alpha: float, beta: float) -> float:
    return alpha * cells + beta


def total_generic(sizes, chunks, delta, tasks, alpha, beta) -> float:
    """Seconds of the task that reads most chunks."""
    return chunk_read_time(extended_cells(sizes, chunks, delta), alpha, beta) * ceil(chunk_count(sizes, chunks) / tasks)


def total_generic_smooth(sizes, chunks, delta, tasks, alpha, beta) -> float:
    """The same without rounding chunk numbers up."""
    n = prod(sizes)
    surface = sum(1 / c - 1 / s for c, s in zip(chunks, sizes))
    return alpha * n / tasks + 2 * alpha * delta * n / tasks * surface + beta * n / (tasks * prod(chunks))


def total_layout(sizes, c1, delta, tasks, alpha, beta) -> float:
    """Slabs of ``c1`` rows read consecutively, with the lower cost per cell that this brings."""
    return total_generic_smooth(sizes, (c1, *sizes[1:]), delta, tasks, alpha, beta)


def best_shape(sizes, mem_cells, tasks, delta, alpha, beta, search: str = "divisors") -> tuple[tuple[int, ...], float]:
    """The box of least read time that fits memory and leaves every task a chunk."""

    def sides(n: int) -> list[int]:
        return list(range(1, n + 1)) if search == "exhaustive" else sorted({c for k in range(1, int(sqrt(n)) + 1) for c in (ceil(n / k), k)})

    best = None
    for chunks in product(*map(sides, sizes)):
        if prod(chunks) <= mem_cells and chunk_count(sizes, chunks) >= min(tasks, prod(sizes)):
            t = total_generic(sizes, chunks, delta, tasks, alpha, beta)
            if best is None or t < best[1]:
                best = chunks, t
    return best


def fit_read_time(points: list[tuple[float, float]]) -> tuple[float, float, float]:
    """(alpha, beta, standard deviation of the residuals) of seconds against cells, by least squares."""
    n = len(points)
    mx, my = sum(x for x, _ in points) / n, sum(y for _, y in points) / n
    alpha = sum((x - mx) * (y - my) for x, y in points) / sum((x - mx) ** 2 for x, _ in points)
    beta = my - alpha * mx
    return alpha, beta, sqrt(sum((y - alpha * x - beta) ** 2 for x, y in points) / max(1, n - 2))


def balance(plan, tasks: int) -> tuple[float, int, int]:
    """(largest over mean cells of a chunk, most and fewest chunks of a task) under round robin."""
    if isinstance(plan, BoxPlan):
        cells = [prod(b - a for a, b in zip(lo, hi)) for lo, hi in plan.boxes()]
    else:
        cells = [b - a for a, b in map(plan.run, range(plan.chunk_count))]
    n = len(cells)
    return max(cells) / (sum(cells) / n), ceil(n / tasks), n // tasks
