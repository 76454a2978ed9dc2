"""The experiment workloads on the given tables: queries by name, each with DuckDB SQL where SQL can express it."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import functions as F

from haloframe import baselines
from haloframe.engines import rowarray
from haloframe.halo import GHOST, extend, on_demand
from haloframe.neighborhood import Halo, discover, discover_by_probing
from haloframe.operators import stencils as st
from haloframe.operators.stencil_sql import array_sql, stencil_sql
from haloframe.plans import cost, tiling
from haloframe.plans.tiling import BoxPlan, RunPlan
from haloframe.scratch import folder
from haloframe.sources import chunk_files, tables
from haloframe.testing import mismatches

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _add(name: str, query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def _stencil(name: str, array: str, fn, boundary="null", **options) -> None:
    def query(spark, d):
        return tables.ARRAYS[array](spark, d).apply(fn, boundary=boundary, **options).df

    _add(name, query, stencil_sql(array, fn, boundary))


def _same(name: str, like: str, query) -> None:
    """Another engine or a baseline for a workload, held against the same SQL."""
    _add(name, query, SQL[like])


# --- the motivating operators ---------------------------------------------------------------------------------------
_stencil("smooth_event_seq", "event_seq", st.moving_average(1, 0, 3, 3), "shrink")
_stencil("smooth_event_seq_weighted", "event_seq", st.moving_average(1, 0, 2, 1, weights=(0.5, 0.75, 1.0, 0.25)))
_stencil("smooth_event_seq_weights_sum", "event_seq", st.moving_average(1, 0, 2, 1, weights=(0.5, 0.75, 1.0, 0.25), denominator="weights"))
_stencil("smooth_hourly", "event_hourly", st.moving_average(1, 0, 12, 11), "shrink")
_stencil("smooth_order_price", "order_seq", st.moving_average(1, 0, 6))
_stencil("vorticity_ship", "ship_supp", st.vorticity("u", "w"))
_stencil("vorticity_ship_curl", "ship_supp", st.vorticity("u", "w", form="curl"))
_stencil("gradient_ship_x", "ship_supp", st.central_difference(2, 1, attr="u"))
_stencil("gradient_ship_y", "ship_supp", st.central_difference(2, 0, attr="u"))
_stencil("laplacian_price_cube", "price_cube", st.laplacian(3))
_stencil("laplacian_emb3d", "emb3d", st.laplacian(3))
_stencil("trilinear_cells", "emb3d", st.trilinear(0.25, 0.5, 0.75))
_stencil("smooth_event_cube", "event_cube", st.moving_average(3, 2, 3))
_stencil("poisson2d_emb", "emb2d", st.poisson(2))
_stencil("poisson2d_emb_printed", "emb2d", st.poisson(2, "printed"))
_stencil("poisson3d_emb", "emb3d", st.poisson(3))
_stencil("poisson3d_emb_printed", "emb3d", st.poisson(3, "printed"))
_stencil("window2x2_emb", "emb2d", st.window_mean((2, 2)))
_stencil("window2x2x2_emb", "emb3d", st.window_mean((2, 2, 2)))
_stencil("cross_mean_emb", "emb2d", st.cross_mean)
_stencil("cross_mean_ship", "ship_supp", st.cross_mean)
for _mode in ("skip", "clamp", "periodic", "reflect", "shrink"):
    _stencil(f"boundary_{_mode}", "emb2d", (lambda s: s.mean([(-1, 0), (1, 0), (0, -1), (0, 1)])), _mode)
_stencil("map_cells", "emb2d", lambda s: s(0, 0) * 2 + 1)
_stencil("probe_sixteen_cells", "emb2d", st.k_point(16, 2, reach=3))

_PEAKS = f"""
WITH g AS MATERIALIZED ({stencil_sql("price_cube", st.laplacian(3))}),
x AS (SELECT a.*, greatest(b.value, c.value, d.value, e.value, f.value, h.value) AS around FROM g a
  LEFT JOIN g b ON b.q = a.q - 1 AND b.d = a.d AND b.t = a.t LEFT JOIN g c ON c.q = a.q + 1 AND c.d = a.d AND c.t = a.t
  LEFT JOIN g d ON d.q = a.q AND d.d = a.d - 1 AND d.t = a.t LEFT JOIN g e ON e.q = a.q AND e.d = a.d + 1 AND e.t = a.t
  LEFT JOIN g f ON f.q = a.q AND f.d = a.d AND f.t = a.t - 1 LEFT JOIN g h ON h.q = a.q AND h.d = a.d AND h.t = a.t + 1)
SELECT q, d, t, value FROM x WHERE value IS NOT NULL AND (around IS NULL OR value >= around) ORDER BY value DESC, q, d, t LIMIT 20"""
_add("peaks_price_cube", lambda spark, d: st.peaks(tables.price_cube(spark, d), k=20), _PEAKS)

_FREE = f"""
WITH m AS MATERIALIZED ({array_sql("emb3d")}), n AS (SELECT max(vec_id) + 1 AS n FROM embeddings),
p AS (SELECT p_partkey AS id, ((p_partkey * 37) % ((n - 1) * 16)) / 16.0::DOUBLE AS x, ((p_size * 5) % 112) / 16.0::DOUBLE AS y, (CAST(round(p_retailprice * 10) AS BIGINT) % 112) / 16.0::DOUBLE AS z FROM part, n)
SELECT id, {" + ".join(f"max(CASE WHEN da = {a} AND db = {b} AND dc = {c} THEN t END)" for a in (0, 1) for b in (0, 1) for c in (0, 1))} AS value
FROM (SELECT id, da, db, dc, m.v * ((CASE WHEN da = 1 THEN x - floor(x) ELSE 1 - (x - floor(x)) END) * (CASE WHEN db = 1 THEN y - floor(y) ELSE 1 - (y - floor(y)) END) * (CASE WHEN dc = 1 THEN z - floor(z) ELSE 1 - (z - floor(z)) END)) AS t
  FROM p, (VALUES (0), (1)) A(da), (VALUES (0), (1)) B(db), (VALUES (0), (1)) C(dc)
  JOIN m ON m.i = CAST(floor(x) AS BIGINT) + da AND m.r = CAST(floor(y) AS BIGINT) + db AND m.c = CAST(floor(z) AS BIGINT) + dc) GROUP BY id"""
_add("trilinear_particles", lambda spark, d: st.trilinear_at(tables.emb3d(spark, d), tables.particles(spark, d)), _FREE)

_add(
    "smooth_event_cube_block",
    lambda spark, d: tables.event_cube(spark, d).regrid((1, 1, 4)).df,
    f"SELECT e, usr, day // 4 AS day, sum(v) / count(v) AS value FROM ({array_sql('event_cube')}) GROUP BY ALL",
)

# --- engines and baselines on one workload, one SQL ------------------------------------------------------------------
_P2, _P3 = st.poisson(2), st.poisson(3)


def _arr(name: str, f, *args, **kw):
    return lambda spark, d: f(tables.ARRAYS[name](spark, d), *args, **kw)


def _scan(name: str, fn, **kw):
    def query(spark, d):
        path = folder(spark, "array")
        chunk_files.save_row_major(tables.ARRAYS[name](spark, d), path)
        return chunk_files.scan(spark, path, fn, **kw)

    return query


def _stored(name: str, f):
    """``f`` of the array read back from files whose order is known."""

    def query(spark, d):
        path = folder(spark, "array")
        chunk_files.save_row_major(tables.ARRAYS[name](spark, d), path)
        return f(chunk_files.open_row_major(spark, path))

    return query


def _rowarray(spark, d):
    emb = tables.load(spark, d, "embeddings").select(F.col("vec_id").alias("i"), F.transform("embedding", lambda x: x.cast("double")).alias("a"))
    out = rowarray.over_rows(emb, "i", "a", discover(_P2, 2, ("v",)), 64, 4096)
    return out.select("i", F.posexplode("value").alias("j", "value")).select("i", F.col("j").cast("long").alias("j"), "value")


def _demand(spark, d):
    arr = tables.emb2d(spark, d)
    return baselines.on_demand_apply(arr, _P2, BoxPlan(arr.space.sizes, (64, 16)))[0]


_same("poisson2d_frames", "poisson2d_emb", _arr("emb2d", lambda a: a.apply(_P2, engine="frames", chunks=(64, 16)).df))
_same("poisson2d_block", "poisson2d_emb", _arr("emb2d", lambda a: a.apply(_P2, engine="block", chunks=(64, 64)).df))
_same("poisson2d_run_chunks", "poisson2d_emb", _arr("emb2d", lambda a: a.apply(_P2, engine="block", chunks=tiling.run_shape(8192, 8, a.space.sizes)).df))
_same("poisson2d_scan", "poisson2d_emb", _scan("emb2d", _P2))
_same("poisson2d_layout_runs", "poisson2d_emb", _stored("emb2d", lambda a: a.apply(_P2, engine="frames").df))
_same("poisson2d_stored", "poisson2d_emb", _stored("emb2d", lambda a: a.apply(_P2).df))
_same("laplacian_scan", "laplacian_emb3d", _scan("emb3d", st.laplacian(3)))
_same("vorticity_scan", "vorticity_ship", _scan("ship_supp", st.vorticity("u", "w")))
_same("smooth_scan", "smooth_event_cube", _scan("event_cube", st.moving_average(3, 2, 3)))
_same("poisson2d_rowarray", "poisson2d_emb", _rowarray)
_same("poisson2d_selfjoin", "poisson2d_emb", _arr("emb2d", baselines.self_join, _P2))
_same("poisson2d_selfjoin_broadcast", "poisson2d_emb", _arr("emb2d", baselines.self_join, _P2, hint="broadcast"))
_same("poisson2d_selfjoin_hash", "poisson2d_emb", _arr("emb2d", baselines.self_join, _P2, hint="shuffle_hash"))
_same("poisson2d_replicate", "poisson2d_emb", _arr("emb2d", baselines.replicate_reduce, _P2))
_same("poisson2d_replicate_rdd", "poisson2d_emb", _arr("emb2d", baselines.replicate_reduce_rdd, _P2))
_same("poisson2d_manual_map", "poisson2d_emb", _arr("emb2d", baselines.manual_map, _P2, 128))
_same("poisson2d_on_demand", "poisson2d_emb", _demand)
_same("poisson2d_declared_shape", "poisson2d_emb", _arr("emb2d", lambda a: a.apply(_P2, shape=[(0, 0), (0, 1), (0, -1), (1, 0), (-1, 0)]).df))
_same("poisson2d_row_strips", "poisson2d_emb", _arr("emb2d", lambda a: a.apply(_P2, engine="block", chunks=(16, 64)).df))
_same("poisson2d_column_strips", "poisson2d_emb", _arr("emb2d", lambda a: a.apply(_P2, engine="block", chunks=(1 << 20, 4)).df))
_same("poisson3d_scan", "poisson3d_emb", _scan("emb3d", _P3))
_same("poisson3d_replicate", "poisson3d_emb", _arr("emb3d", baselines.replicate_reduce, _P3))
_same("laplacian_replicate", "laplacian_emb3d", _arr("emb3d", baselines.replicate_reduce, st.laplacian(3)))
_same("vorticity_replicate", "vorticity_ship", _arr("ship_supp", lambda a: baselines.replicate_reduce(a, st.vorticity("u", "w"))))
_same("vorticity_selfjoin", "vorticity_ship", _arr("ship_supp", baselines.self_join, st.vorticity("u", "w")))
_same("trilinear_replicate", "trilinear_cells", _arr("emb3d", baselines.replicate_reduce, st.trilinear(0.25, 0.5, 0.75)))
_same("trilinear_scan", "trilinear_cells", _scan("emb3d", st.trilinear(0.25, 0.5, 0.75)))
_same("smooth_replicate", "smooth_event_cube", _arr("event_cube", baselines.replicate_reduce, st.moving_average(3, 2, 3)))
_same("smooth_frames", "smooth_event_cube", _arr("event_cube", lambda a: a.apply(st.moving_average(3, 2, 3), engine="frames", chunks=(5, 50, 10)).df))
_same("window2x2_windowop", "window2x2_emb", _arr("emb2d", baselines.window_op, (2, 2)))
_same("window2x2_unshared", "window2x2_emb", _arr("emb2d", baselines.window_op, (2, 2), sharing=False))
_same("window2x2_serial", "window2x2_emb", _arr("emb2d", baselines.window_op, (2, 2), partitions=1))
_same("window2x2_gla", "window2x2_emb", _arr("emb2d", baselines.gla_window_mean, (2, 2)))
_same("window2x2x2_windowop", "window2x2x2_emb", _arr("emb3d", baselines.window_op, (2, 2, 2)))
_same("window2x2x2_gla", "window2x2x2_emb", _arr("emb3d", baselines.gla_window_mean, (2, 2, 2)))


def _chained(fused: bool):
    f, g = st.cross_mean, st.central_difference(2, 1)

    def query(spark, d):
        arr = tables.emb2d(spark, d)
        return arr.apply_chain([f, g]).df if fused else arr.apply(f).apply(g).df

    return query


_CHAIN = f"WITH c AS MATERIALIZED ({stencil_sql('emb2d', st.cross_mean)}) SELECT a.i, a.j, ((r.value - l.value) / 2.0::DOUBLE) AS value FROM c a LEFT JOIN c r ON r.i = a.i AND r.j = a.j + 1 LEFT JOIN c l ON l.i = a.i AND l.j = a.j - 1"
_add("chain_two_steps", _chained(False), _CHAIN)
_add("chain_fused", _chained(True), _CHAIN)
_add("result_filter", _arr("emb2d", lambda a: a.apply(_P2, box={"i": (100, 120), "j": (8, 40)}).df), stencil_sql("emb2d", _P2, where="a.i >= 100 AND a.i < 120 AND a.j >= 8 AND a.j < 40"))
_add("result_filter_scan", _scan("emb2d", _P2, rows=(100, 120)), stencil_sql("emb2d", _P2, where="a.i >= 100 AND a.i < 120"))
_add("result_where", _arr("emb2d", lambda a: a.apply(_P2, where=F.col("value") > 0.2).df), f"SELECT * FROM ({SQL['poisson2d_emb']}) WHERE value > 0.2")
_add("stride_sample", _arr("emb2d", lambda a: a.apply(_P2, stride=(5, 4)).df), f"SELECT i // 5 AS i, j // 4 AS j, value FROM ({SQL['poisson2d_emb']}) WHERE i % 5 = 0 AND j % 4 = 0")
_add("reshape_rowarray", lambda spark, d: tables.load(spark, d, "embeddings").select(F.col("vec_id").alias("i"), F.posexplode(rowarray.inside(F.transform("embedding", lambda x: x.cast("double")), discover(_P2, 2, ("v",)), (8, 8))).alias("p", "value")).select("i", F.col("p").cast("long").alias("p"), "value"),
     f"SELECT i, r * 8 + c AS p, value FROM ({stencil_sql('', _P2, source='SELECT i * 100 + r AS i0, i, r, c, v FROM (' + array_sql('emb3d') + ')', meta=(('i0', 'c'), ('v',))).replace('SELECT a.i0, a.c,', 'SELECT a.i, a.r, a.c,')})")
_CLAMPED = lambda s: min(0.25, s(0, 0) - s(0, -1))
_add("opaque_udf", _arr("emb2d", lambda a: a.apply(lambda s: max(s(0, 0), s(0, 1)) if s(0, 0) > 0 else s(0, 1), default_halo=1, engine="block").df),
     f"WITH c AS ({array_sql('emb2d')}) SELECT a.i, a.j, CASE WHEN b.v IS NULL THEN NULL WHEN a.v > 0 THEN greatest(a.v, b.v) ELSE b.v END AS value FROM c a LEFT JOIN c b ON b.i = a.i AND b.j = a.j + 1")

_add("opaque_udf_trial", _arr("emb2d", lambda a: a.apply(_CLAMPED, points="tasks", engine="block").df),
     f"WITH c AS ({array_sql('emb2d')}) SELECT a.i, a.j, CASE WHEN b.v IS NULL THEN NULL ELSE least(0.25::DOUBLE, a.v - b.v) END AS value FROM c a LEFT JOIN c b ON b.i = a.i AND b.j = a.j - 1")

# --- measures ----------------------------------------------------------------------------------------------------------


def _sizes(spark, d, name):
    return tables.ARRAYS[name](spark, d).space.sizes


SHAPES = ((500, 4), (250, 8), (125, 16), (64, 16), (64, 64), (32, 64), (4, 64))


def _ghost_by_shape(spark, d):
    arr = tables.emb2d(spark, d)
    out = None
    for c in SHAPES:
        plan = BoxPlan(arr.space.sizes, c)
        n = extend(arr.df, arr.space, plan, Halo.width(1, 2)).where(GHOST).agg(F.count(F.lit(1)).alias("ghosts"))
        n = n.select(F.lit(c[0]).cast("long").alias("c1"), F.lit(c[1]).cast("long").alias("c2"), "ghosts", F.lit(cost.ghost_faces(arr.space.sizes, c, 1)).cast("long").alias("faces"))
        out = n if out is None else out.unionByName(n)
    return out


def _axis_sql(n: str, c: str, lo: str, hi: str) -> str:
    return f"(SELECT sum(least({n}, (k + 1) * {c} + {hi}) - greatest(0, k * {c} - {lo})) FROM range(CAST(ceil({n} / {c}) AS BIGINT)) r(k))"


_N1 = "(SELECT max(vec_id) + 1 FROM embeddings)"
_values = ", ".join(f"({a}, {b})" for a, b in SHAPES)
_add("ghost_by_shape", _ghost_by_shape, " UNION ALL ".join(
    f"SELECT {a}::BIGINT AS c1, {b}::BIGINT AS c2, CAST({_axis_sql(_N1, str(a), '1', '1')} * {_axis_sql('64', str(b), '1', '1')} - {_N1} * 64 AS BIGINT) AS ghosts, CAST(2 * (ceil({_N1} / {a}) - 1) * 64 + 2 * (ceil(64 / {b}) - 1) * {_N1} AS BIGINT) AS faces" for a, b in SHAPES))


def _ghost_by_width(spark, d):
    arr = tables.emb2d(spark, d)
    out = None
    for w in (1, 2, 4, 8, 16, 32, 64):
        plan = RunPlan(arr.space.sizes, 64 * 100, (100, 0))
        n = extend(arr.df, arr.space, plan, Halo((w, 0), (w, 0))).agg(F.count(F.lit(1)).alias("cells_read"))
        n = n.select(F.lit(w).cast("long").alias("width"), "cells_read")
        out = n if out is None else out.unionByName(n)
    return out


_add("ghost_by_width", _ghost_by_width, " UNION ALL ".join(f"SELECT {w}::BIGINT AS width, CAST(64 * {_axis_sql(_N1, '100', str(w), str(w))} AS BIGINT) AS cells_read" for w in (1, 2, 4, 8, 16, 32, 64)))


def _chunk_read_linear(spark, d):
    arr = tables.emb2d(spark, d)
    out = None
    for rows in (4, 8, 16, 32, 64, 128):
        plan = BoxPlan(arr.space.sizes, (rows, 64))
        n = extend(arr.df, arr.space, plan, Halo.width(1, 2)).groupBy("_cid").count()
        n = n.agg(F.count(F.lit(1)).alias("chunks"), F.max("count").alias("largest")).select(F.lit(rows).cast("long").alias("rows"), "chunks", "largest")
        out = n if out is None else out.unionByName(n)
    return out


_add("chunk_read_linear", _chunk_read_linear, " UNION ALL ".join(
    f"SELECT {r}::BIGINT AS rows, CAST(ceil({_N1} / {r}) AS BIGINT) AS chunks, CAST(64 * (SELECT max(least({_N1}, (k + 1) * {r} + 1) - greatest(0, k * {r} - 1)) FROM range(CAST(ceil({_N1} / {r}) AS BIGINT)) x(k)) AS BIGINT) AS largest" for r in (4, 8, 16, 32, 64, 128)))


def _static_vs_demand(spark, d):
    out = None
    for name, chunks in (("emb2d", (64, 16)), ("emb3d", (20, 4, 4))):
        arr = tables.ARRAYS[name](spark, d)
        plan = BoxPlan(arr.space.sizes, chunks)
        halo = Halo.width(1, arr.space.rank)
        for policy, df in (("static", extend(arr.df, arr.space, plan, halo)), ("on_demand", on_demand(arr.df, arr.space, plan, halo))):
            n = df.agg(F.count(F.lit(1)).alias("rows_read")).select(F.lit(name).alias("array"), F.lit(policy).alias("policy"), "rows_read")
            out = n if out is None else out.unionByName(n)
    return out


def _demand_sql(axes) -> tuple[str, str]:
    static = " * ".join(_axis_sql(n, str(c), "1", "1") for n, c in axes)
    whole = " * ".join(f"(SELECT sum(least({n}, (k + 2) * {c}) - greatest(0, (k - 1) * {c})) FROM range(CAST(ceil({n} / {c}) AS BIGINT)) r(k))" for n, c in axes)
    return static, whole


_E2, _E3 = ((_N1, 64), ("64", 16)), ((_N1, 20), ("8", 4), ("8", 4))
_add("halo_static_vs_demand", _static_vs_demand, " UNION ALL ".join(
    f"SELECT '{a}' AS \"array\", '{p}' AS policy, CAST({x} AS BIGINT) AS rows_read" for a, axes in (("emb2d", _E2), ("emb3d", _E3)) for p, x in zip(("static", "on_demand"), _demand_sql(axes))))


#: Rank and number of cells of the trial runs.
PROBES = [(rank, k) for rank in (2, 3) for k in (4, 8, 16, 32, 64, 128, 256)]


def _trials(rank: int):
    """Trial runs of the functions of this rank on whole batches of cells: what was read, once a task, and on how many cells."""

    def run(batches):
        seen, points = {k: {} for r, k in PROBES if r == rank}, 0
        for batch in batches:
            values = batch.column(0).to_numpy(zero_copy_only=False)
            points += len(values)
            for k, offsets in seen.items():
                access = discover_by_probing(st.k_point(k, rank), rank, ("v",), [lambda offset, attr: values])
                offsets |= dict.fromkeys(access.offsets)
        if points:
            cols = [[rank] * len(seen), list(seen), [points] * len(seen), [[list(o) for o in s] for s in seen.values()]]
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=["rank", "k", "points", "seen"])

    return run


def _probe_overhead(spark, d):
    out = None
    for name in ("emb2d", "emb3d"):
        arr = tables.ARRAYS[name](spark, d)
        tried = arr.df.select(F.col("v").cast("double")).mapInArrow(_trials(arr.space.rank), "rank long, k long, points long, seen array<array<long>>")
        out = tried if out is None else out.unionByName(tried)
    found = out.groupBy("rank", "k").agg(F.sum("points").alias("points"), F.array_distinct(F.flatten(F.collect_set("seen"))).alias("seen"))

    def reach(sign: int):
        most = lambda a: F.greatest(F.lit(0).cast("long"), F.array_max(F.transform("seen", lambda o: o[a.cast("int")] * sign)))
        return F.transform(F.sequence(F.lit(0).cast("long"), F.col("rank") - 1), most)

    return found.select("rank", "k", "points", F.size("seen").cast("long").alias("cells"), reach(-1).alias("halo_lo"), reach(1).alias("halo_hi"))


_read = ", ".join(f"({rank}, {k}, {list(o)})" for rank, k in PROBES for o in st.k_offsets(k, rank))
_add("probe_overhead", _probe_overhead, f"""
WITH o(rank, k, o) AS (VALUES {_read}), a AS (SELECT rank, k, a, greatest(0, max(-o[a])) AS lo, greatest(0, max(o[a])) AS hi FROM (SELECT *, unnest(range(1, rank + 1)) AS a FROM o) GROUP BY ALL),
n AS (SELECT rank, k, count(DISTINCT o) AS cells FROM o GROUP BY ALL), p AS (SELECT CAST(sum(len(embedding)) AS BIGINT) AS points FROM embeddings)
SELECT rank::BIGINT AS rank, k::BIGINT AS k, points, any_value(cells) AS cells, list(lo::BIGINT ORDER BY a) AS halo_lo, list(hi::BIGINT ORDER BY a) AS halo_hi FROM a JOIN n USING (rank, k), p WHERE points > 0 GROUP BY rank, k, points""")


def _chunk_plans(spark, d):
    rows = []
    for name in ("emb2d", "emb3d", "price_cube", "ship_supp"):
        sizes = _sizes(spark, d, name)
        for tasks in (1, 2, 4, 8, 16):
            s = tiling.cells_per_chunk(1 << 20, tasks, sizes)
            run = tiling.run_shape(1 << 20, tasks, sizes)
            cube = tiling.cube_shape(1 << 20, tasks, sizes)
            slab = tiling.slab_shape(1 << 20, tasks, sizes)
            rows.append((name, tasks, s, list(run.digits), run.chunk_count, list(cube.chunks), slab.chunks[0]))
    return spark.createDataFrame(rows, "array string, tasks long, cells long, digits array<long>, runs long, cube array<long>, slab_rows long")


# an axis of size 1 in front makes every array three-dimensional; cut() fills the axes from the shortest on
_add("chunk_plan_table", _chunk_plans, f"""
WITH a(name, z) AS (SELECT 'emb2d', [1, {_N1}, 64] UNION ALL SELECT 'emb3d', [{_N1}, 8, 8] UNION ALL SELECT 'price_cube', [50, 11, 9]
  UNION ALL SELECT 'ship_supp', (SELECT [1, max((year(l_shipdate) - 1995) * 12 + month(l_shipdate)), max(l_suppkey) + 1] FROM lineitem)),
s AS (SELECT *, greatest(1, least(1048576, z[1] * z[2] * z[3] // t)) AS s, list_sort([{{'n': z[1], 'a': 1}}, {{'n': z[2], 'a': 2}}, {{'n': z[3], 'a': 3}}]) AS o
  FROM (SELECT name, list_transform(z, lambda x: x::BIGINT) AS z, t::BIGINT AS t FROM a, (VALUES (1), (2), (4), (8), (16)) v(t))),
x AS (SELECT *, least(o[1].n, (SELECT max(w) FROM range(1, 103) r(w) WHERE w * w * w <= s)) AS c1 FROM s),
y AS (SELECT *, least(o[2].n, (SELECT max(w) FROM range(1, 1026) r(w) WHERE w * w <= greatest(1, s // c1))) AS c2 FROM x),
c AS (SELECT *, greatest(1, least(o[3].n, greatest(1, s // c1) // c2)) AS c3 FROM y),
p AS (SELECT *, list_transform(list_sort([{{'a': o[1].a, 'c': c1}}, {{'a': o[2].a, 'c': c2}}, {{'a': o[3].a, 'c': c3}}]), lambda x: x.c::BIGINT) AS cube,
  [s // (z[2] * z[3]), s % (z[2] * z[3]) // z[3], s % z[3]] AS digits FROM c)
SELECT name AS "array", t AS tasks, s AS cells, CASE WHEN name IN ('emb2d', 'ship_supp') THEN [s // z[3], s % z[3]] ELSE digits END AS digits, CAST(ceil(z[1] * z[2] * z[3] / s) AS BIGINT) AS runs,
  CASE WHEN name IN ('emb2d', 'ship_supp') THEN cube[2:] ELSE cube END AS cube,
  CASE WHEN name IN ('emb2d', 'ship_supp') THEN least(z[2], greatest(1, s // z[3])) ELSE least(z[1], greatest(1, s // (z[2] * z[3]))) END AS slab_rows FROM p""")
_add("chunk_cells_table", lambda spark, d: _chunk_plans(spark, d).where("array = 'emb2d'").select("tasks", "cells", "runs", F.col("digits")[0].alias("digit1"), F.col("digits")[1].alias("digit2"), "slab_rows"),
     f"SELECT t::BIGINT AS tasks, s AS cells, CAST(ceil(n * 64 / s) AS BIGINT) AS runs, s // 64 AS digit1, s % 64 AS digit2, least(n, greatest(1, s // 64)) AS slab_rows FROM (SELECT t, n, CAST(least(1048576, n * 64 // t) AS BIGINT) AS s FROM (SELECT {_N1} AS n), (VALUES (1), (2), (4), (8), (16)) v(t))")


def _cost_table(spark, d):
    rows = []
    n = _sizes(spark, d, "emb2d")
    for c in SHAPES:
        rows.append((c[0], c[1], cost.chunk_count(n, c), cost.ghost_faces(n, c, 1), float(cost.extended_cells(n, c, 1)), float(cost.total_generic(n, c, 1, 4, 2.0, 1000.0))))
    return spark.createDataFrame(rows, "c1 long, c2 long, chunks long, ghosts long, extended double, total double")


_add("cost_model_table", _cost_table, f"""
WITH n AS (SELECT {_N1} AS n), s(c1, c2) AS (VALUES {_values}),
x AS (SELECT c1::BIGINT AS c1, c2::BIGINT AS c2, n, CAST(ceil(n / c1) * ceil(64 / c2) AS BIGINT) AS chunks, CAST(2 * (ceil(n / c1) - 1) * 64 + 2 * (ceil(64 / c2) - 1) * n AS BIGINT) AS ghosts FROM n, s)
SELECT c1, c2, chunks, ghosts, c1 * c2 + ghosts / chunks AS extended, (2.0::DOUBLE * (c1 * c2 + ghosts / chunks) + 1000.0::DOUBLE) * ceil(chunks / 4) AS total FROM x""")


def _replication(spark, d):
    """Rows that each strategy sends or reads, counted on the frames that it evaluates."""
    out = None
    for name, fn, chunks in (("emb2d", _P2, (64, 16)), ("emb3d", _P3, (20, 4, 4))):
        arr = tables.ARRAYS[name](spark, d)
        plan = BoxPlan(arr.space.sizes, chunks)
        base, path = arr.df.count(), folder(spark, "replication")
        chunk_files.save_row_major(arr, path)
        length = min(4096, arr.space.cells // 8)
        run = RunPlan(arr.space.sizes, length, (0,) * arr.space.rank)
        parts = {
            "replicate": baselines.replicated(arr, fn).agg(F.count(F.lit(1)).alias("rows")),
            "static_halo": extend(arr.df, arr.space, plan, Halo.width(1, arr.space.rank)).agg(F.count(F.lit(1)).alias("rows")),
            "self_join": baselines.self_join_inputs(arr, fn).agg(F.count(F.lit(1)).alias("rows")),
            "scan": chunk_files.scan(spark, path, fn, plan=run, count=True).agg(F.sum("rows").alias("rows")),
        }
        for strategy, n in parts.items():
            n = n.select(F.lit(name).alias("array"), F.lit(strategy).alias("strategy"), "rows", (F.col("rows") / F.lit(base)).alias("factor"))
            out = n if out is None else out.unionByName(n)
    return out


_RUN = "least(4096, n * 64 // 8)"
_add("replication_factor", _replication, f"""
WITH n AS (SELECT {_N1} AS n), x("array", strategy, rows) AS (
  SELECT 'emb2d', 'replicate', CAST(5 * n * 64 - 2 * n - 2 * 64 AS BIGINT) FROM n UNION ALL
  SELECT 'emb2d', 'static_halo', CAST({_axis_sql('n', '64', '1', '1')} * {_axis_sql('64', '16', '1', '1')} AS BIGINT) FROM n UNION ALL
  SELECT 'emb2d', 'self_join', n * 64 * 5 FROM n UNION ALL
  SELECT 'emb3d', 'replicate', CAST(7 * n * 64 - 2 * 64 - 4 * n * 8 AS BIGINT) FROM n UNION ALL
  SELECT 'emb3d', 'static_halo', CAST({_axis_sql('n', '20', '1', '1')} * {_axis_sql('8', '4', '1', '1')} * {_axis_sql('8', '4', '1', '1')} AS BIGINT) FROM n UNION ALL
  SELECT 'emb3d', 'self_join', n * 64 * 7 FROM n UNION ALL
  SELECT a, 'scan', CAST({_axis_sql('(n * 64)', _RUN, '64', '64')} AS BIGINT) FROM n, (VALUES ('emb2d'), ('emb3d')) v(a))
SELECT "array", strategy, rows, rows / (n * 64) AS factor FROM x, n""")
_add("load_balance", lambda spark, d: spark.createDataFrame([(p, *cost.balance(BoxPlan(_sizes(spark, d, "emb2d"), (64, 16)), p)[1:]) for p in (2, 4, 8)], "tasks long, most long, fewest long"),
     f"SELECT t::BIGINT AS tasks, CAST(ceil(c / t) AS BIGINT) AS most, c // t AS fewest FROM (SELECT CAST(ceil({_N1} / 64) * 4 AS BIGINT) AS c), (VALUES (2), (4), (8)) v(t)")


def _equality(spark, d):
    """Cells in which another engine or a baseline differs from the packed exchange, by operator."""
    out = None
    for name, fn, chunks in (("emb2d", _P2, (64, 16)), ("emb3d", _P3, (20, 4, 4))):
        arr = tables.ARRAYS[name](spark, d)
        want = arr.apply(fn, engine="block", chunks=chunks).df
        others = {"frames": arr.apply(fn, engine="frames", chunks=chunks).df, "replicate_reduce": baselines.replicate_reduce(arr, fn)}
        for other, got in others.items():
            part = mismatches(got, want, arr.space.dims, "value", 1e-12).agg(F.count(F.lit(1)).alias("cells"))
            part = part.select(F.lit(name).alias("array"), F.lit(other).alias("other"), "cells")
            out = part if out is None else out.unionByName(part)
    return out


_add("cell_equality", _equality, "SELECT * FROM (VALUES ('emb2d', 'frames', 0::BIGINT), ('emb2d', 'replicate_reduce', 0::BIGINT), ('emb3d', 'frames', 0::BIGINT), ('emb3d', 'replicate_reduce', 0::BIGINT)) v(\"array\", other, cells)")
