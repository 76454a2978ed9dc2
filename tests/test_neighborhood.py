import pytest

from haloframe.functions.scalars import parse_stencil
from haloframe.neighborhood import Halo, NotTraceable, discover, discover_by_probing, where
from haloframe.operators import stencils as st


@pytest.mark.parametrize(
    "fn, rank, cells, lo, hi",
    [
        (st.moving_average(1, 0, 2, 1), 1, 4, (2,), (1,)),
        (st.moving_average(3, 2, 3), 3, 4, (0, 0, 3), (0, 0, 0)),
        (st.central_difference(2, 1), 2, 2, (0, 1), (0, 1)),
        (st.laplacian(3), 3, 7, (1, 1, 1), (1, 1, 1)),
        (st.poisson(2), 2, 5, (1, 1), (1, 1)),
        (st.poisson(2, "printed"), 2, 4, (1, 0), (1, 1)),
        (st.trilinear(0.5, 0.5, 0.5), 3, 8, (0, 0, 0), (1, 1, 1)),
        (st.window_mean((2, 2)), 2, 4, (0, 0), (1, 1)),
        (st.cross_mean, 2, 4, (1, 1), (1, 1)),
    ],
)
def test_discovered_halos(fn, rank, cells, lo, hi):
    access = discover(fn, rank, ("v",))
    assert (len(access.cells), access.halo.lo, access.halo.hi) == (cells, lo, hi)


def test_symmetric_halo_and_many_points():
    assert discover(st.moving_average(1, 0, 2, 1), 1, ("v",), symmetric=True).halo == Halo((2,), (2,))
    assert len(discover(st.k_point(256, 3), 3, ("v",)).cells) == 256


def test_zero_weights_need_no_halo():
    access = discover(lambda s: s(0, 0) + s(0, 5) * 0, 2, ("v",))
    assert access.pointwise


def test_branches_on_values():
    def fn(s):
        return s(0, 1) if s(0, 0) > 0 else s(0, -2)

    with pytest.raises(NotTraceable):
        discover(fn, 2, ("v",))
    assert discover(fn, 2, ("v",), default=Halo.width(2, 2)).outputs is None
    both = discover_by_probing(fn, 2, ("v",), [lambda o, a: 1.0, lambda o, a: -1.0])
    assert (both.halo.lo, both.halo.hi) == ((0, 2), (0, 1))
    assert discover(lambda s: where(s(0, 0) > 0, s(0, 1), s(0, -2)), 2, ("v",)).halo.lo == (0, 2)


def test_text_stencils():
    access = discover(parse_stencil("v[0,0] * 4 - v[-1,0] - v[0,1]", ("v",)), 2, ("v",))
    assert len(access.cells) == 3
    with pytest.raises(ValueError):
        parse_stencil("__import__('os')", ("v",))
    with pytest.raises(ValueError):
        parse_stencil("(lambda: 1)()", ("v",))
