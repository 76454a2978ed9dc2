"""Operators around the method: shapes, joins, aggregates, windows, order and sets over cell tables."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Window
from pyspark.sql import functions as F

from haloframe.operators.stencil_sql import array_sql
from haloframe.halo import touching
from haloframe.neighborhood import Halo
from haloframe.plans.tiling import BoxPlan
from haloframe.scratch import folder
from haloframe.sources import chunk_files, tables
from haloframe.sources.tables import load

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _add(name: str, query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def _cells(name: str, f):
    """A query over the cells of an array."""
    return lambda spark, d: f(tables.ARRAYS[name](spark, d).df)


def A(name: str) -> str:
    return f"({array_sql(name)})"


# --- projection, filter, shape -----------------------------------------------------------------------------------------
_add("subarray", _cells("emb2d", lambda c: c.where("i between 10 and 19 and j between 4 and 11")), f"SELECT * FROM {A('emb2d')} WHERE i BETWEEN 10 AND 19 AND j BETWEEN 4 AND 11")
_add("slice_dim", _cells("emb3d", lambda c: c.where("r = 3").drop("r")), f"SELECT i, c, v FROM {A('emb3d')} WHERE r = 3")
_add("filter_cells", _cells("event_cube", lambda c: c.where("v > 5000")), f"SELECT * FROM {A('event_cube')} WHERE v > 5000")
_add("transpose", _cells("emb2d", lambda c: c.select(F.col("j").alias("i"), F.col("i").alias("j"), "v")), f"SELECT j AS i, i AS j, v FROM {A('emb2d')}")
_add("reshape", _cells("emb2d", lambda c: c.select("i", F.floor(F.col("j") / 8).cast("long").alias("r"), (F.col("j") % 8).alias("c"), "v")), f"SELECT * FROM {A('emb3d')}")
_add("densify", lambda spark, d: tables.event_cube(spark, d).df, array_sql("event_cube"))
_add("sparsify", _cells("event_cube", lambda c: c.where("v <> 0")), f"SELECT * FROM {A('event_cube')} WHERE v <> 0")
_add("concat_axis", lambda spark, d: (lambda a: a.df.unionByName(a.df.withColumn("i", F.col("i") + a.space.sizes[0])))(tables.emb2d(spark, d)), f"SELECT * FROM {A('emb2d')} UNION ALL SELECT i + (SELECT max(vec_id) + 1 FROM embeddings), j, v FROM {A('emb2d')}")
_add("shift", _cells("emb2d", lambda c: c.withColumn("i", F.col("i") + 7)), f"SELECT i + 7 AS i, j, v FROM {A('emb2d')}")


def _round_trip(save, open_, *args):
    def query(spark, d):
        path = folder(spark, "array")
        save(tables.emb2d(spark, d), path, *args)
        return open_(spark, path).df

    return query


_add("save_row_major", _round_trip(chunk_files.save_row_major, chunk_files.open_row_major), array_sql("emb2d"))
_add("save_column_major", _round_trip(chunk_files.save_row_major, chunk_files.open_row_major, "col"), array_sql("emb2d"))
_add("save_packed", _round_trip(chunk_files.save_packed, chunk_files.open_packed, (125, 16)), array_sql("emb2d"))


def _format(fmt: str):
    def query(spark, d):
        path = folder(spark, fmt)
        tables.write_cells(load(spark, d, "events").select("event_id", "user_id", "value"), path, fmt)
        return tables.read_cells(spark, path, fmt, "event_id long, user_id long, value double")

    return query


for _fmt in ("csv", "json", "orc"):
    _add(f"cells_{_fmt}", _format(_fmt), "SELECT event_id, user_id, value FROM events")

# --- joins ---------------------------------------------------------------------------------------------------------------
_U, _W = f"(SELECT m, s, u FROM {A('ship_supp')} WHERE u > 20)", f"(SELECT m, s, w FROM {A('ship_supp')} WHERE w > 5000000)"


def _aligned(how: str, hint: str | None = "merge"):
    def query(spark, d):
        c = tables.ship_supp(spark, d).df
        left, right = c.where("u > 20").select("m", "s", "u"), c.where("w > 5000000").select("m", "s", "w")
        return left.join(right.hint(hint) if hint else right, ["m", "s"], how).select("m", "s", "u", "w")

    return query


for _how in ("inner", "left", "full"):
    _add(f"join_aligned_{_how}", _aligned(_how), f"SELECT m, s, u, w FROM {_U} x {_how} JOIN {_W} y USING (m, s)")
_add("join_shuffle_hash", _aligned("inner", "shuffle_hash"), SQL["join_aligned_inner"])


def _labelled(spark, d):
    names = load(spark, d, "supplier").join(F.broadcast(load(spark, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey"))
    names = names.join(F.broadcast(load(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "n_name", "r_name")
    return tables.ship_supp(spark, d).df.join(names, F.col("s") == F.col("s_suppkey")).select("m", "s", "u", "n_name", "r_name")


_add("join_broadcast_dim", _labelled, f"SELECT m, s, u, n_name, r_name FROM {A('ship_supp')} JOIN supplier ON s = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
for _how, _not in (("semi", ""), ("anti", "NOT ")):
    _add(f"join_{_how}_mask", lambda spark, d, how=_how: load(spark, d, "documents").join(load(spark, d, "labels"), "doc_id", f"left_{how}").select("doc_id", "n_chars"),
         f"SELECT doc_id, n_chars FROM documents WHERE {_not}EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = documents.doc_id)")
_add("join_range_chunk", lambda spark, d: (lambda a: a.df.select("i", "j", BoxPlan(a.space.sizes, (64, 16)).chunk_id(("i", "j")).alias("cid")))(tables.emb2d(spark, d)),
     f"SELECT i, j, CAST((i // 64) * 4 + j // 16 AS BIGINT) AS cid FROM {A('emb2d')}")


def _touching(spark, d):
    plan = BoxPlan(tables.emb2d(spark, d).space.sizes, (125, 16))
    ids = spark.range(plan.chunk_count).select(F.col("id").alias("cid"))
    for n, (k, c, w, m, size) in zip("ij", zip((0, 1), plan.chunks, plan.weights(), plan.counts, plan.sizes)):
        at = F.floor(F.col("cid") / w).cast("long") % m
        ids = ids.withColumns({f"{n}0": at * c, f"{n}1": F.least((at + 1) * c, F.lit(size))})
    other = ids.select(*[F.col(c).alias(f"o_{c}") for c in ids.columns])
    near = (F.col("o_i0") < F.col("i1") + 1) & (F.col("o_i1") > F.col("i0") - 1) & (F.col("o_j0") < F.col("j1") + 1) & (F.col("o_j1") > F.col("j0") - 1)
    # boxes that touch start at most a chunk apart on the first axis, which gives the join a key
    mine = ids.withColumn("strip", F.explode(F.array(*[F.floor(F.col("i0") / plan.chunks[0]) + k for k in (-1, 0, 1)])))
    other = other.withColumn("o_strip", F.floor(F.col("o_i0") / plan.chunks[0]))
    return mine.join(other, (F.col("strip") == F.col("o_strip")) & near & (F.col("cid") != F.col("o_cid"))).select("cid", F.col("o_cid").alias("near"))


_add("join_theta_boxes", _touching, "WITH b AS (SELECT a * 4 + b AS cid, a, b FROM range(CAST(ceil((SELECT max(vec_id) + 1 FROM embeddings) / 125) AS BIGINT)) x(a), range(4) y(b)) SELECT p.cid, q.cid AS near FROM b p JOIN b q ON abs(p.a - q.a) <= 1 AND abs(p.b - q.b) <= 1 AND p.cid <> q.cid")
_add("udtf_neighbours", lambda spark, d: touching(spark, BoxPlan(tables.emb2d(spark, d).space.sizes, (125, 16)), Halo.width(1, 2)), SQL["join_theta_boxes"])
_add("join_interval_particle", lambda spark, d: tables.particles(spark, d).select("id", F.floor("x").cast("long").alias("i"), F.floor("y").cast("long").alias("r"), F.floor("z").cast("long").alias("c")).join(tables.emb3d(spark, d).df, ["i", "r", "c"]).select("id", "v"),
     f"SELECT id, v FROM (SELECT p_partkey AS id, CAST(floor(((p_partkey * 37) % (((SELECT max(vec_id) FROM embeddings)) * 16)) / 16.0) AS BIGINT) AS i, CAST(floor(((p_size * 5) % 112) / 16.0) AS BIGINT) AS r, CAST(floor((CAST(round(p_retailprice * 10) AS BIGINT) % 112) / 16.0) AS BIGINT) AS c FROM part) JOIN {A('emb3d')} USING (i, r, c)")

_HOUR0 = "TIMESTAMP_NTZ'2024-01-01 00:00:00'"


def _asof(spark, d):
    """The last event at or before each hour of its day, by one window over events and hours together."""
    events = load(spark, d, "events").select("ts", "event_id", F.date_trunc("day", F.col("ts").cast("timestamp")).cast("date").alias("day"))
    hours = spark.range(tables.event_hourly(spark, d).space.cells).select(F.expr(f"{_HOUR0} + make_dt_interval(0, CAST(id AS INT))").alias("ts"), F.lit(None).cast("long").alias("event_id"), F.col("id").alias("hour"))
    hours = hours.withColumn("day", F.col("ts").cast("date"))
    both = events.withColumn("hour", F.lit(None).cast("long")).unionByName(hours)
    upto = Window.partitionBy("day").orderBy("ts", F.col("hour").isNotNull(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last_event", F.last("event_id", True).over(upto)).where("hour is not null").select("hour", "last_event")


_add("join_asof", _asof, "WITH h AS (SELECT k AS hour, TIMESTAMP '2024-01-01' + to_hours(k) AS t FROM range((SELECT max(datediff('hour', TIMESTAMP '2024-01-01', ts)) + 1 FROM events)) r(k)) SELECT hour, (SELECT arg_max(event_id, (ts, event_id)) FROM events e WHERE e.ts <= h.t AND CAST(e.ts AS DATE) = CAST(h.t AS DATE)) AS last_event FROM h")
_add("join_cross_grid", lambda spark, d: (lambda a: a.df.sparkSession.range(a.space.cells).select(*[c.alias(x) for c, x in zip(a.space.coordinates(F.col("id")), a.space.dims)]))(tables.event_cube(spark, d)), f"SELECT e, usr, day FROM {A('event_cube')}")


def _cogroup(spark, d):
    """Only ghosts travel: chunks meet the slabs of their neighbours and sum each cell's predecessor along the first axis."""
    arr = tables.emb3d(spark, d)
    plan = BoxPlan(arr.space.sizes, (50, 8, 8))
    cid = plan.chunk_id(arr.space.dims)
    core = arr.df.withColumn("cid", cid)
    slabs = core.where((F.col("i") + 1) % 50 == 0).withColumn("cid", F.col("cid") + 1)

    def run(chunk: pa.Table, halo: pa.Table) -> pa.Table:
        both = pa.concat_tables([chunk, halo])
        i, r, c, v = (both.column(k).to_numpy() for k in ("i", "r", "c", "v"))
        if not chunk.num_rows:
            return pa.table({"i": pa.array([], pa.int64()), "r": pa.array([], pa.int64()), "c": pa.array([], pa.int64()), "value": pa.array([], pa.float64())})
        base = i.min()
        block = np.full((i.max() - base + 1, 8, 8), np.nan)
        block[i - base, r, c] = v
        n = chunk.num_rows
        prev = np.where(i[:n] > base, block[np.maximum(i[:n] - base - 1, 0), r[:n], c[:n]], np.nan)
        return pa.table({"i": i[:n], "r": r[:n], "c": c[:n], "value": pa.array(v[:n] - prev, mask=np.isnan(prev))})

    return core.groupBy("cid").cogroup(slabs.groupBy("cid")).applyInArrow(run, "i long, r long, c long, value double")


_add("join_cogroup_halo", _cogroup, f"WITH c AS MATERIALIZED {A('emb3d')} SELECT a.i, a.r, a.c, a.v - b.v AS value FROM c a LEFT JOIN c b ON b.i = a.i - 1 AND b.r = a.r AND b.c = a.c")

# --- aggregation ----------------------------------------------------------------------------------------------------------
for _agg, _sql in (("mean", "sum(v) / count(v)"), ("sum", "sum(v)"), ("min", "min(v)"), ("max", "max(v)")):
    _add(f"regrid_{_agg}", lambda spark, d, g=_agg: tables.price_cube(spark, d).regrid((5, 3, 3), g).df, f"SELECT q // 5 AS q, d // 3 AS d, t // 3 AS t, {_sql} AS value FROM {A('price_cube')} GROUP BY 1, 2, 3")
_add("reduce_axis", _cells("price_cube", lambda c: c.groupBy("q", "d").agg(F.sum("v").alias("v"))), f"SELECT q, d, sum(v) AS v FROM {A('price_cube')} GROUP BY q, d")
_add("global_stats", _cells("price_cube", lambda c: c.agg(F.count("v").alias("n"), F.min("v").alias("lo"), F.max("v").alias("hi"), (F.sum("v") / F.count("v")).alias("mean"))), f"SELECT count(v) AS n, min(v) AS lo, max(v) AS hi, sum(v) / count(v) AS mean FROM {A('price_cube')}")
_add("distinct_count", lambda spark, d: load(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users")), "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
_add("approx_distinct", lambda spark, d: load(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users")))
_add("percentile_exact", lambda spark, d: load(spark, d, "events").groupBy("event_type").agg(F.percentile("event_id", F.lit(0.5)).alias("median")), "SELECT event_type, median(event_id) AS median FROM events GROUP BY 1")
_add("percentile_approx", lambda spark, d: load(spark, d, "events").groupBy("event_type").agg(F.percentile_approx("value", 0.9).alias("p90")))
_add("histogram", _cells("emb2d", lambda c: c.groupBy(F.expr("width_bucket(v, -0.5, 0.5, 20)").cast("long").alias("bin")).agg(F.count(F.lit(1)).alias("n"))), f"SELECT CAST(CASE WHEN v < -0.5 THEN 0 WHEN v >= 0.5 THEN 21 ELSE floor((v + 0.5) / 1.0 * 20) + 1 END AS BIGINT) AS bin, count(*) AS n FROM {A('emb2d')} GROUP BY 1")
_add("rollup_ship", _cells("ship_supp", lambda c: c.withColumn("y", F.floor(F.col("m") / 12).cast("long")).rollup("y", "m").agg(F.sum("u").alias("u"))), f"SELECT y, m, sum(u) AS u FROM (SELECT m // 12 AS y, m, u FROM {A('ship_supp')}) GROUP BY ROLLUP (y, m)")
_add("cube_event", _cells("event_cube", lambda c: c.cube("e", "day").agg(F.sum("v").alias("v"))), f"SELECT e, day, sum(v) AS v FROM {A('event_cube')} GROUP BY CUBE (e, day)")
_add("grouping_sets_price", _cells("price_cube", lambda c: c.groupingSets([[F.col("q")], [F.col("d"), F.col("t")], []], "q", "d", "t").agg(F.sum("v").alias("v"))), f"SELECT q, d, t, sum(v) AS v FROM {A('price_cube')} GROUP BY GROUPING SETS ((q), (d, t), ())")
_add("pivot_types", lambda spark, d: load(spark, d, "events").groupBy("user_id").pivot("event_type", list(tables.EVENT_TYPES)).agg(F.count(F.lit(1))).select("user_id", *[F.coalesce(F.col(t), F.lit(0)).cast("long").alias(t) for t in tables.EVENT_TYPES]),
     "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in tables.EVENT_TYPES) + " FROM events GROUP BY user_id")


def _gla_stats(spark, d):
    def partial(batches):
        for b in batches:
            v = b.column(0).to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array([len(v)]), pa.array([float(v.sum())]), pa.array([float(v.max()) if len(v) else None], pa.float64())], names=["n", "s", "hi"])

    parts = tables.price_cube(spark, d).df.select("v").mapInArrow(partial, "n long, s double, hi double")
    return parts.agg(F.sum("n").alias("n"), (F.sum("s") / F.sum("n")).alias("mean"), F.max("hi").alias("hi"))


_add("gla_stats", _gla_stats, f"SELECT count(v) AS n, sum(v) / count(v) AS mean, max(v) AS hi FROM {A('price_cube')}")
_add("sort_agg_collect", _cells("emb2d", lambda c: c.groupBy("i").agg(F.transform(F.array_sort(F.collect_list(F.struct("j", "v"))), lambda x: x["v"]).alias("line"))), f"SELECT i, list(v ORDER BY j) AS line FROM {A('emb2d')} GROUP BY i")

# --- windows, order, sets ---------------------------------------------------------------------------------------------------


def _by_user():
    return Window.partitionBy("user_id").orderBy("event_id")


_OVER = "(PARTITION BY user_id ORDER BY event_id"
_add("win_lag_lead", lambda spark, d: load(spark, d, "events").select("event_id", F.lag("value").over(_by_user()).alias("before"), F.lead("value", 2).over(_by_user()).alias("after")), f"SELECT event_id, lag(value) OVER {_OVER}) AS before, lead(value, 2) OVER {_OVER}) AS after FROM events")


def _whole():
    return _by_user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


_add("win_first_last_nth", lambda spark, d: load(spark, d, "events").select("event_id", F.first("value").over(_whole()).alias("a"), F.last("value").over(_whole()).alias("b"), F.nth_value("value", 2).over(_whole()).alias("c")),
     "SELECT event_id, first_value(value) OVER w AS a, last_value(value) OVER w AS b, nth_value(value, 2) OVER w AS c FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")


def _ranked(*ties: str):
    return Window.partitionBy("o_orderpriority").orderBy("o_orderdate", *ties)


_add("win_rank_family", lambda spark, d: load(spark, d, "orders").select("o_orderkey", F.row_number().over(_ranked("o_orderkey")).cast("long").alias("rn"), F.rank().over(_ranked()).cast("long").alias("rk"), F.dense_rank().over(_ranked()).cast("long").alias("dr"), F.ntile(4).over(_ranked("o_orderkey")).cast("long").alias("nt"), F.percent_rank().over(_ranked()).alias("pr"), F.cume_dist().over(_ranked()).alias("cd")),
     "SELECT o_orderkey, row_number() OVER x AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER x AS nt, percent_rank() OVER w AS pr, cume_dist() OVER w AS cd FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_orderdate), x AS (PARTITION BY o_orderpriority ORDER BY o_orderdate, o_orderkey)")
_add("win_rows_frame", lambda spark, d: load(spark, d, "events").select("event_id", F.max("value").over(_by_user().rowsBetween(-2, 2)).alias("hi")), f"SELECT event_id, max(value) OVER {_OVER} ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS hi FROM events")
_add("win_range_frame", lambda spark, d: load(spark, d, "events").select("event_id", F.count(F.lit(1)).over(_by_user().rangeBetween(-500, 500)).alias("n")), f"SELECT event_id, count(*) OVER {_OVER} RANGE BETWEEN 500 PRECEDING AND 500 FOLLOWING) AS n FROM events")
_add("win_running", lambda spark, d: load(spark, d, "events").select("event_id", F.count(F.lit(1)).over(_by_user().rowsBetween(Window.unboundedPreceding, 0)).alias("n")), f"SELECT event_id, count(*) OVER {_OVER} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS n FROM events")
_add("win_time_range", lambda spark, d: load(spark, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("event_type").orderBy("us").rangeBetween(-3_600_000_000, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM events")
_add("topk_global", _cells("price_cube", lambda c: c.orderBy(F.col("v").desc(), "q", "d", "t").limit(15)), f"SELECT * FROM {A('price_cube')} ORDER BY v DESC, q, d, t LIMIT 15")
_add("topk_per_slice", _cells("price_cube", lambda c: c.withColumn("rk", F.row_number().over(Window.partitionBy("q").orderBy(F.col("v").desc(), "d", "t")).cast("long")).where("rk <= 3")), f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY q ORDER BY v DESC, d, t) AS rk FROM {A('price_cube')}) WHERE rk <= 3")
_add("sort_row_major", _cells("emb2d", lambda c: c.orderBy("i", "j")), f"SELECT * FROM {A('emb2d')} ORDER BY i, j")
_add("limit_offset", _cells("emb2d", lambda c: c.orderBy("i", "j").offset(1000).limit(50)), f"SELECT * FROM {A('emb2d')} ORDER BY i, j LIMIT 50 OFFSET 1000")
_X, _Y = f"SELECT m, s FROM {A('ship_supp')} WHERE u > 30", f"SELECT m, s FROM {A('ship_supp')} WHERE w > 9000000"


def _sets(f):
    def query(spark, d):
        c = tables.ship_supp(spark, d).df
        return f(c.where("u > 30").select("m", "s"), c.where("w > 9000000").select("m", "s"))

    return query


for _name, _f, _op in (
    ("union", lambda a, b: a.union(b).distinct(), "UNION"),
    ("union_all", lambda a, b: a.unionAll(b), "UNION ALL"),
    ("intersect", lambda a, b: a.intersect(b), "INTERSECT"),
    ("except", lambda a, b: a.subtract(b), "EXCEPT"),
    ("except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL"),
):
    _add(f"set_{_name}", _sets(_f), f"{_X} {_op} {_Y}")

