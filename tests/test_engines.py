"""Engines, boundaries and baselines against NumPy on small arrays."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from haloframe import baselines
from haloframe.array import GridArray
from haloframe.halo import extend, on_demand
from haloframe.neighborhood import Halo, HaloOverrun
from haloframe.operators import stencils as st
from haloframe.plans import cost
from haloframe.plans.tiling import BoxPlan, run_shape
from haloframe.sources import chunk_files, tables
from haloframe.testing import assert_same_cells, mismatches


def make(spark, values: np.ndarray, missing=()):
    dims = tuple("ijkl"[: values.ndim])
    rows = [(*map(int, i), float(v)) for i, v in np.ndenumerate(values) if i not in missing]
    df = spark.createDataFrame(rows, ", ".join(f"{d} long" for d in dims) + ", v double")
    return GridArray.from_cells(df, dims, ("v",), values.shape)


def table(df, rank):
    return {tuple(r[:rank]): r[rank] for r in df.collect()}


def brute(values, weights, missing=()):
    out = {}
    for i in np.ndindex(values.shape):
        if i in missing:
            continue
        total = None
        for o, w in weights.items():
            j = tuple(a + b for a, b in zip(i, o))
            if any(a < 0 or a >= n for a, n in zip(j, values.shape)) or j in missing:
                total = None
                break
            total = values[j] * w if total is None else total + values[j] * w
        out[i] = None if total is None else float(total)
    return out


def function(weights):
    def fn(s):
        total = None
        for o, w in weights.items():
            total = s(*o) * w if total is None else total + s(*o) * w
        return total

    return fn


@pytest.mark.parametrize("shape", [(9,), (6, 5), (4, 3, 5), (3, 2, 3, 2)])
def test_random_stencils_agree_everywhere(spark, shape):
    rng = random.Random(len(shape))
    values = np.array([rng.randint(-9, 9) for _ in range(int(np.prod(shape)))], float).reshape(shape)
    missing = {tuple(n // 2 for n in shape)}
    weights = {}
    while len(weights) < 4:
        weights[tuple(rng.randint(-2, 2) for _ in shape)] = float(rng.randint(1, 5))
    weights.setdefault((0,) * len(shape), 1.0)
    arr, fn, want = make(spark, values, missing), function(weights), brute(values, weights, missing)
    for engine in ("frames", "block"):
        for chunks in ((2,) * len(shape), (1,) * len(shape), (10,) * len(shape), run_shape(7, 1, shape)):
            assert table(arr.apply(fn, engine=engine, chunks=chunks).df, len(shape)) == want, (engine, chunks)
    assert table(baselines.self_join(arr, fn), len(shape)) == want
    assert table(baselines.replicate_reduce(arr, fn), len(shape)) == want
    assert table(baselines.replicate_reduce_rdd(arr, fn), len(shape)) == want
    assert table(baselines.manual_map(arr, fn, 2), len(shape)) == want
    assert table(baselines.on_demand_apply(arr, fn, BoxPlan(shape, (2,) * len(shape)))[0], len(shape)) == want


def test_scan_in_place(spark, tmp_path):
    values = np.arange(35.0).reshape(7, 5)
    weights = {(0, 0): 4.0, (-1, 0): -1.0, (0, 1): 2.0, (1, -1): 1.0}
    arr = make(spark, values)
    for order in ("row", "col"):
        chunk_files.save_row_major(arr, f"{tmp_path}/{order}", order)
        got = chunk_files.scan(spark, f"{tmp_path}/{order}", function(weights), mem_cells=6, tasks=3)
        assert table(got, 2) == brute(values, weights)
        assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()


def test_plans_have_the_expected_shape(spark):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        arr = make(spark, np.arange(36.0).reshape(6, 6))
        plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
        frames = plan(arr.apply(st.poisson(2), engine="frames", chunks=(3, 3)).df)
        assert frames.count("Exchange ") == 1 and frames.count("Window ") == 1 and frames.count("Sort ") == 1
        assert plan(baselines.replicate_reduce(arr, st.poisson(2))).count("Exchange ") == 1
        assert "Exchange" not in plan(arr.apply(lambda s: s(0, 0) * 2).df)
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")


def test_boundaries(spark):
    values = np.arange(12.0).reshape(3, 4)
    arr = make(spark, values)
    fn = lambda s: s(-2, 0) + s(0, 1)
    modes = {"clamp": "edge", "reflect": "reflect", "periodic": "wrap"}
    for engine in ("frames", "block"):
        for mode, numpy_mode in modes.items():
            p = np.pad(values, 2, mode=numpy_mode)
            want = {(i, j): p[i, j + 2] + p[i + 2, j + 3] for i in range(3) for j in range(4)}
            assert table(arr.apply(fn, engine=engine, boundary=mode, chunks=(2, 2)).df, 2) == want, mode
        p = np.pad(values, 2, constant_values=9.0)
        want = {(i, j): p[i, j + 2] + p[i + 2, j + 3] for i in range(3) for j in range(4)}
        assert table(arr.apply(fn, engine=engine, boundary=("constant", 9.0)).df, 2) == want
        assert set(table(arr.apply(fn, engine=engine, boundary="skip").df, 2)) == {(2, j) for j in range(3)}


def test_halo_rows_equal_the_counted_ghosts(spark):
    arr = make(spark, np.zeros((9, 8)))
    for chunks, w in (((3, 3), 1), ((2, 5), 2), ((1, 8), 3)):
        plan = BoxPlan((9, 8), chunks)
        halo = Halo.width(w, 2)
        assert extend(arr.df, arr.space, plan, halo).count() == 72 + cost.ghost_exact((9, 8), plan, halo.lo, halo.hi)
        assert on_demand(arr.df, arr.space, plan, halo).count() >= extend(arr.df, arr.space, plan, halo).count()


def test_too_small_a_halo_or_shape_is_refused(spark):
    arr = make(spark, np.zeros((3, 3)))
    with pytest.raises(HaloOverrun):
        arr.apply(lambda s: s(0, 2), halo=(1, 1))
    with pytest.raises(HaloOverrun):
        arr.apply(lambda s: s(0, 2), shape=[(0, 0), (0, 1)])


def test_duplicate_cells_are_found(spark):
    df = spark.createDataFrame([(0, 1.0), (0, 2.0)], "i long, v double")
    with pytest.raises(ValueError):
        GridArray.from_cells(df, ("i",), ("v",), check=True)


def test_algebra(spark):
    i, j, k = np.indices((4, 5, 3)).astype(float)
    linear = make(spark, 2 * i - 3 * j + k)
    inner = [v for v in table(linear.apply(st.laplacian(3)).df, 3).values() if v is not None]
    assert inner and set(inner) == {0.0}
    got = table(linear.apply(st.trilinear(0.25, 0.5, 0.75)).df, 3)
    assert all(v is None or v == 2 * (a + 0.25) - 3 * (b + 0.5) + c + 0.75 for (a, b, c), v in got.items())
    assert table(linear.apply(st.poisson(3)).df, 3) == table(linear.apply(st.laplacian(3)).df, 3)
    flat = make(spark, np.full(9, 5.0))
    assert set(table(flat.apply(st.moving_average(1, 0, 2, 2), boundary="shrink").df, 1).values()) == {5.0}


def test_particles_and_mesh_are_never_broadcast(spark):
    d = "/root/testdata/sf0.001"
    got = st.trilinear_at(tables.emb3d(spark, d), tables.particles(spark, d))
    assert "Broadcast" not in got._jdf.queryExecution().executedPlan().toString()


def test_self_join_broadcasts_no_more_than_its_bound(spark):
    def joins(rows):
        path = spark.range(rows * 50_000).selectExpr("id div 50000 AS i", "id % 50000 AS j", "id * 1.0D AS v")
        arr = GridArray.from_cells(path, ("i", "j"), ("v",), (rows, 50_000))
        plan = baselines.self_join(arr, st.poisson(2), hint="broadcast")._jdf.queryExecution().executedPlan().toString()
        return plan.count("BroadcastHashJoin"), plan.count("SortMergeJoin")

    assert joins(1) == (4, 0)
    assert joins(10) == (0, 4)


def test_known_sums(spark):
    emb = tables.emb2d(spark, "/root/testdata/sf0.01")
    row = emb.apply(st.poisson(2)).df.agg(F.count(F.lit(1)), F.count("value"), F.sum("value")).first()
    assert tuple(row) == (32000, 30876, pytest.approx(1.885023116337834, abs=1e-12))


def test_chain_equals_two_steps(spark):
    arr = make(spark, np.arange(30.0).reshape(6, 5) ** 2)
    f, g = st.cross_mean, st.central_difference(2, 1)
    assert table(arr.apply_chain([f, g]).df, 2) == table(arr.apply(f).apply(g).df, 2)


def test_mismatches_finds_values_rows_and_missing_cells(spark):
    def cells(*rows):
        return spark.createDataFrame(rows, "i long, value double")

    want = cells((0, 1.0), (1, None), (2, float("nan")), (3, 4.0), (4, 5.0), (4, 6.0))
    assert_same_cells(want, want, ("i",))
    got = cells((0, 1.5), (1, None), (2, float("nan")), (3, 4.0 + 1e-13), (4, 5.0), (5, 6.0))
    assert sorted(r["i"] for r in mismatches(got, want, ("i",), tolerance=1e-12).collect()) == [0, 4, 5]
    assert sorted(r["i"] for r in mismatches(got, want, ("i",)).collect()) == [0, 3, 4, 5]
    assert [r["i"] for r in mismatches(cells((7, None)), cells((7, 0.0)), ("i",), tolerance=1.0).collect()] == [7]
    assert mismatches(want.limit(0), want.limit(0), ("i",)).count() == 0
    with pytest.raises(AssertionError, match="'i': 0"):
        assert_same_cells(got, want, ("i",))
