"""Worked numbers, closed forms against brute force, and properties of the cost model."""

from itertools import product
from math import prod

import pytest

from haloframe.plans import cost, tiling
from haloframe.plans.tiling import BoxPlan


def brute(sizes, chunks, lo, hi):
    plan = BoxPlan(sizes, chunks)
    total = 0
    for a, b in plan.boxes():
        wide = prod(min(n, y + h) - max(0, x - l) for x, y, n, l, h in zip(a, b, sizes, lo, hi))
        total += wide - prod(y - x for x, y in zip(a, b))
    return total


@pytest.mark.parametrize(
    "sizes, chunks, delta, faces, box",
    [
        ((9, 9), (3, 3), 1, 72, 88),
        ((9, 27), (3, 3), 1, 252, 316),
        ((27, 27), (1, 9), 1, 1512, 1720),
        ((500, 64), (64, 16), 1, 3896, 3980),
        ((500, 64), (125, 16), 1, 3384, 3420),
        ((500, 8, 8), (4, 4, 4), 1, 31872, 42800),
        ((500, 8, 8), (20, 8, 8), 1, 3072, 3072),
        ((50, 11, 9), (11, 11, 9), 1, 792, 792),
        ((83, 100), (46, 46), 1, 532, 540),
    ],
)
def test_ghost_counts(sizes, chunks, delta, faces, box):
    lo = hi = (delta,) * len(sizes)
    plan = BoxPlan(sizes, chunks)
    assert cost.ghost_faces(sizes, chunks, delta) == faces
    assert cost.ghost_exact(sizes, plan, lo, hi) == box == brute(sizes, chunks, lo, hi)


def test_thin_last_chunk_is_clipped():
    assert cost.ghost_faces((10,), (3,), 2) == 12
    assert cost.ghost_exact((10,), BoxPlan((10,), (3,)), (2,), (2,)) == 11


def test_square_and_strip_have_twelve_and_twenty_face_ghosts():
    for chunk, faces, box in (((3, 3), 12, 16), ((1, 9), 20, 24)):
        assert 2 * sum(9 // c for c in chunk) == faces
        assert prod(c + 2 for c in chunk) - 9 == box


def test_run_digits():
    assert [tiling.run_shape(10**9, p, (4, 9)).digits for p in (2, 3, 6)] == [(2, 0), (1, 3), (0, 6)]
    assert [tiling.run_shape(10**9, p, (500, 64)).digits for p in (4, 8)] == [(125, 0), (62, 32)]
    assert [tiling.run_shape(10**9, p, (500, 8, 8)).digits for p in (4, 8)] == [(125, 0, 0), (62, 4, 0)]
    run = tiling.run_shape(10**9, 4, (50, 11, 9))
    assert (run.length, run.digits) == (1237, (12, 5, 4))


def test_cube_rules():
    assert [tiling.cube_shape(10**9, p, (500, 64), "nearest").chunks[0] for p in (4, 8)] == [89, 63]
    assert [tiling.cube_shape(10**9, p, (500, 8, 8), "nearest").chunks[0] for p in (4, 8)] == [20, 16]
    assert tiling.cube_shape(8, 1, (4, 4), "nearest").chunks == (3, 3)
    assert tiling.cube_shape(8, 1, (4, 4), "fit").chunks == (2, 2)
    balanced = tiling.cube_shape(10**9, 8, (500, 8, 8)).chunks
    assert balanced[1:] == (8, 8) and prod(balanced) <= 4000


def test_published_layouts_have_four_chunks():
    assert cost.chunk_count((10000, 30000), (5000, 15000)) == 4
    assert cost.chunk_count((1000, 1000, 400), (1000, 1000, 100)) == 4


def test_smooth_form_equals_the_stepped_one_when_all_divides():
    args = ((64, 64), (16, 16), 1, 4, 2.0, 5.0)
    assert cost.total_generic(*args) == pytest.approx(cost.total_generic_smooth(*args))


def test_cubes_cost_least_among_shapes_of_one_volume():
    sizes, volume = (64, 64, 64), 512
    shapes = [c for c in product((1, 2, 4, 8, 16, 32, 64), repeat=3) if prod(c) == volume]
    assert min(shapes, key=lambda c: cost.total_generic_smooth(sizes, c, 1, 8, 1.0, 1.0)) == (8, 8, 8)
    best, _ = cost.best_shape(sizes, volume, 8, 1, 1.0, 0.0)
    assert best == (8, 8, 8)


def test_slab_form_is_the_generic_one_cut_on_the_first_axis():
    assert cost.total_layout((100, 50), 10, 1, 4, 2.0, 3.0) == cost.total_generic_smooth((100, 50), (10, 50), 1, 4, 2.0, 3.0)


def test_fit_and_balance():
    alpha, beta, sd = cost.fit_read_time([(x, 3 * x + 2) for x in (1, 2, 5, 9)])
    assert (alpha, beta) == pytest.approx((3, 2)) and sd == pytest.approx(0)
    assert cost.balance(BoxPlan((10, 10), (5, 5)), 3) == (1.0, 2, 1)


def test_chunk_ids_and_boxes_agree():
    plan = BoxPlan((7, 5), (3, 2))
    cells = {}
    for cid, (lo, hi) in enumerate(plan.boxes()):
        for c in product(*map(range, lo, hi)):
            assert c not in cells
            cells[c] = cid
    assert len(cells) == 35
