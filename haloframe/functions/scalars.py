"""Scalar functions over the given tables, and the user-function surface."""

import ast
import re
from collections.abc import Callable

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from haloframe.array import GridArray
from haloframe.neighborhood import exp, greatest, least, sqrt, where
from haloframe.operators import stencils as st
from haloframe.operators.stencil_sql import array_sql, stencil_sql
from haloframe.plans.tiling import BoxPlan
from haloframe.sources import tables
from haloframe.sources.tables import load

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _add(name, query, sql=None):
    QUERIES[name] = query
    if sql:
        SQL[name] = sql




def _fn_math(spark, d):
    quantity, price = F.col("l_quantity"), F.col("l_extendedprice")
    return load(spark, d, "lineitem").groupBy("l_orderkey", "l_linenumber").agg(
        F.sum(F.floor(price)).cast("long").alias("fl"),
        F.sum(F.ceil(price)).cast("long").alias("ce"),
        F.max(F.pmod(-quantity, F.lit(7.0))).alias("pm"),
        F.max(F.expr("CAST(l_quantity AS BIGINT) div 4")).alias("dv"),
        F.max(F.sqrt(quantity)).alias("sq"),
        F.min(F.abs(F.sign(quantity - 25))).alias("sg"),
        F.max(F.greatest(quantity, F.lit(10.0))).alias("gr"),
        F.min(F.least(quantity, F.lit(10.0))).alias("le"),
        F.max(F.try_divide(quantity, quantity - quantity)).alias("td"),
    )


_add("fn_math", _fn_math,
    "SELECT l_orderkey, l_linenumber, CAST(sum(floor(l_extendedprice)) AS BIGINT) AS fl, CAST(sum(ceil(l_extendedprice)) AS BIGINT) AS ce, max(((-l_quantity % 7) + 7) % 7) AS pm, max(CAST(l_quantity AS BIGINT) // 4) AS dv, max(sqrt(l_quantity)) AS sq, min(abs(sign(l_quantity - 25)))::DOUBLE AS sg, max(greatest(l_quantity, 10.0::DOUBLE)) AS gr, min(least(l_quantity, 10.0::DOUBLE)) AS le, max(l_quantity / nullif(l_quantity - l_quantity, 0)) AS td FROM lineitem GROUP BY 1, 2")


def _ts():
    return F.col("ts").cast("timestamp")


_add("fn_date", lambda spark, d: load(spark, d, "events").select("event_id", F.year("ts").cast("long").alias("y"), F.month("ts").cast("long").alias("mo"), F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("dd"), F.unix_micros(_ts()).alias("us"), F.unix_seconds(F.date_trunc("hour", _ts())).alias("hr"), F.unix_seconds(_ts() + F.expr("INTERVAL 1 DAY")).alias("nx")),
     "SELECT event_id, year(ts) AS y, month(ts) AS mo, datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS dd, epoch_us(ts) AS us, CAST(floor(epoch(date_trunc('hour', ts))) AS BIGINT) AS hr, CAST(floor(epoch(ts + INTERVAL 1 DAY)) AS BIGINT) AS nx FROM events")
_add("fn_string", lambda spark, d: load(spark, d, "documents").select("doc_id", F.length("text").cast("long").alias("n"), F.lower("lang").alias("lo"), F.size(F.split("text", "\n")).cast("long").alias("lines"), F.substring("text", 1, 10).alias("head"), F.regexp_extract("source", "([0-9]+)", 1).alias("num"), F.concat_ws("-", "lang", "source").alias("tag")),
     "SELECT doc_id, length(text) AS n, lower(lang) AS lo, len(string_split(text, chr(10))) AS lines, substr(text, 1, 10) AS head, regexp_extract(source, '([0-9]+)', 1) AS num, concat_ws('-', lang, source) AS tag FROM documents")
_add("fn_json", lambda spark, d: load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k bigint")["k"].alias("k2")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k2 FROM events")


def _vector():
    return F.transform("embedding", lambda x: x.cast("double"))


_add("fn_array", lambda spark, d: load(spark, d, "embeddings").select("vec_id", F.aggregate(_vector(), F.lit(0.0), lambda a, x: F.greatest(a, x)).alias("hi"), F.get(_vector(), 3).alias("third"), F.size(F.slice(_vector(), 2, 5)).cast("long").alias("five"), F.aggregate(F.zip_with(F.slice(_vector(), 1, 2), F.slice(_vector(), 3, 2), lambda a, b: a - b), F.lit(0.0), lambda a, x: a + x).alias("z"), F.array_sort(_vector())[0].alias("lo"), F.size(F.flatten(F.array(_vector(), _vector()))).cast("long").alias("twice")),
     "WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS a FROM embeddings) SELECT vec_id, greatest(0.0::DOUBLE, list_max(a)) AS hi, a[4] AS third, len(a[2:6]) AS five, (0.0::DOUBLE + (a[1] - a[3])) + (a[2] - a[4]) AS z, list_min(a) AS lo, 2 * len(a) AS twice FROM e")


def _codes():
    return F.map_from_arrays(F.array(*map(F.lit, tables.EVENT_TYPES)), F.sequence(F.lit(0).cast("long"), F.lit(4).cast("long")))


_add("fn_map", lambda spark, d: load(spark, d, "events").select("event_id", F.try_element_at(_codes(), F.col("event_type")).alias("code"), F.size(F.map_keys(_codes())).cast("long").alias("n"), F.try_element_at(F.transform_values(_codes(), lambda k, v: v * 10), F.lit("view")).alias("ten"), F.try_element_at(_codes(), F.lit("none")).alias("none")),
     "SELECT event_id, CAST(list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) AS BIGINT) - 1 AS code, 5::BIGINT AS n, 40::BIGINT AS ten, NULL::BIGINT AS none FROM events")
_add("fn_conditional", lambda spark, d: tables.event_cube(spark, d).df.select("e", "usr", "day", F.when(F.col("v") > 9000, "high").when(F.col("v") > 0, "low").otherwise("none").alias("c"), F.coalesce(F.nullif("v", F.lit(0.0)), F.lit(-1.0)).alias("x"), F.isnan(F.when(F.col("v") > 0, F.lit(float("nan"))).otherwise(F.col("v"))).alias("nan")),
     f"SELECT e, usr, day, CASE WHEN v > 9000 THEN 'high' WHEN v > 0 THEN 'low' ELSE 'none' END AS c, coalesce(nullif(v, 0), -1.0::DOUBLE) AS x, v > 0 AS nan FROM ({array_sql('event_cube')})")
_add("fn_cast", lambda spark, d: load(spark, d, "events").select("event_id", F.round(F.col("value") * 100).cast("long").alias("cents"), F.col("event_id").cast("string").alias("s"), F.unix_seconds(_ts()).alias("sec"), F.col("value").cast("decimal(18,2)").cast("double").alias("dec")),
     "SELECT event_id, CAST(round(value * 100) AS BIGINT) AS cents, CAST(event_id AS VARCHAR) AS s, CAST(floor(epoch(ts)) AS BIGINT) AS sec, CAST(CAST(value AS DECIMAL(18,2)) AS DOUBLE) AS dec FROM events")


# --- user functions ---------------------------------------------------------------------------------------------------------
def _udf_stencil(spark, d):
    def smooth(s):
        return where(s(0, 0) > 0, sqrt(abs(s(0, 1))), exp(-s(0, 0))) + least(s(0, 0), s(0, 1)) - greatest(s(0, 0), 0.25)

    return tables.emb2d(spark, d).apply(smooth, engine="block", chunks=(128, 32)).df


_add("udf_stencil", _udf_stencil)


def _udf_scalar_arrow(spark, d):
    @F.pandas_udf("double")
    def scaled(v: pd.Series) -> pd.Series:
        return v * 2.0 + 1.0

    return tables.emb2d(spark, d).df.select("i", "j", scaled("v").alias("value"))


def _udf_arrow(spark, d):
    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pc.add(pc.multiply(b.column(2), 2.0), 1.0)], names=["i", "j", "value"])

    return tables.emb2d(spark, d).df.select("i", "j", "v").mapInArrow(run, "i long, j long, value double")


_double = f"SELECT i, j, v * 2.0::DOUBLE + 1.0::DOUBLE AS value FROM ({array_sql('emb2d')})"
_add("udf_scalar_arrow", _udf_scalar_arrow, _double)
_add("udf_map_in_arrow", _udf_arrow, _double)


def _udaf_grouped(spark, d):
    @F.pandas_udf("double")
    def spread(v: pd.Series) -> float:
        return float(v.max() - v.min())

    df = tables.price_cube(spark, d).df
    return df.groupBy(F.floor(F.col("q") / 5).cast("long").alias("q"), F.col("d")).agg(spread("v").alias("value"))


_add("udaf_grouped", _udaf_grouped, f"SELECT q // 5 AS q, d, max(v) - min(v) AS value FROM ({array_sql('price_cube')}) GROUP BY 1, 2")


def register(spark: SparkSession) -> None:
    """``chunk_grid(size, chunk)`` and ``stencil_offsets(name, rank)`` for SQL."""

    @udtf(returnType="cid: bigint, lo: bigint, hi: bigint")
    class ChunkGrid:
        def eval(self, size: int, chunk: int):
            for k, lo in enumerate(range(0, size, chunk)):
                yield k, lo, min(size, lo + chunk)

    @udtf(returnType="n: int, offset: array<int>")
    class StencilOffsets:
        def eval(self, name: str, rank: int):
            faces = [tuple(s if a == b else 0 for b in range(rank)) for a in range(rank) for s in (-1, 1)]
            offsets = {"faces": faces, "cross": [(0,) * rank, *faces]}[name]
            for n, o in enumerate(offsets):
                yield n, list(o)

    spark.udtf.register("chunk_grid", ChunkGrid)
    spark.udtf.register("stencil_offsets", StencilOffsets)


def _chunk_grid(spark, d):
    """Each user's events as a series in chunks of 64."""
    register(spark)
    load(spark, d, "events").createOrReplaceTempView("haloframe_events")
    return spark.sql("SELECT user_id AS usr, g.cid, g.lo, g.hi FROM (SELECT user_id, count(*) AS n FROM haloframe_events GROUP BY user_id) s, LATERAL chunk_grid(s.n, 64) g")


def _offsets(spark, d):
    """The cross around each cell: for each offset the cells that have this neighbour, and the neighbours' quantity."""
    register(spark)
    tables.ship_supp(spark, d).df.createOrReplaceTempView("haloframe_ship_supp")
    return spark.sql(
        "SELECT /*+ MERGE(y) */ n, a, b, count(*) AS cells, sum(u) AS quantity FROM"
        " (SELECT /*+ BROADCAST(o) */ o.n, o.offset[0] AS a, o.offset[1] AS b, m + o.offset[0] AS m, s + o.offset[1] AS s FROM haloframe_ship_supp CROSS JOIN stencil_offsets('cross', 2) o) x"
        " JOIN haloframe_ship_supp y USING (m, s) GROUP BY n, a, b"
    )


_add("udtf_chunk_grid", _chunk_grid, "SELECT usr, k AS cid, k * 64 AS lo, least(n, k * 64 + 64) AS hi FROM (SELECT user_id AS usr, n, unnest(range((n + 63) // 64)) AS k FROM (SELECT user_id, count(*) AS n FROM events GROUP BY user_id))")
_add("udtf_offsets", _offsets,
     f"""WITH c AS MATERIALIZED ({array_sql('ship_supp')}),
x AS MATERIALIZED (SELECT n, a, b, m + a AS m, s + b AS s FROM c, (VALUES (0, 0, 0), (1, -1, 0), (2, 1, 0), (3, 0, -1), (4, 0, 1)) t(n, a, b))
SELECT n, a, b, count(*) AS cells, sum(y.u) AS quantity FROM x JOIN c y ON y.m = x.m AND y.s = x.s GROUP BY n, a, b""")

_TOKEN = re.compile(r"([A-Za-z_]\w*)\[([^\]]+)\]")
_SAFE = (ast.Expression, ast.BinOp, ast.UnaryOp, ast.Add, ast.Sub, ast.Mult, ast.Div, ast.USub, ast.Call, ast.Name, ast.Load, ast.Constant, ast.Compare, ast.Lt, ast.Gt, ast.LtE, ast.GtE)


def parse_stencil(text: str, attrs: tuple[str, ...]) -> Callable:
    """A function of a neighbourhood from text such as ``4 * v[0,0] - v[-1,0] - v[1,0]``.

    Bracketed numbers are relative offsets. Arithmetic, comparisons and sqrt, exp, abs, least, greatest, where are known.
    """
    found: list[tuple[str, tuple[int, ...]]] = []

    def note(m: re.Match) -> str:
        if m[1] not in attrs:
            raise ValueError(f"no attribute {m[1]}")
        found.append((m[1], tuple(int(x) for x in m[2].split(","))))
        return f"_c{len(found) - 1}"

    tree = ast.parse(_TOKEN.sub(note, text), mode="eval")
    names = {"sqrt": sqrt, "exp": exp, "abs": abs, "least": least, "greatest": greatest, "where": where}
    known = {*names, *(f"_c{k}" for k in range(len(found)))}
    for node in ast.walk(tree):
        if not isinstance(node, _SAFE):
            raise ValueError(f"{type(node).__name__} is not part of a stencil")
        if isinstance(node, ast.Name) and node.id not in known or isinstance(node, ast.Constant) and not isinstance(node.value, (int, float)):
            raise ValueError(f"{ast.unparse(node)} is not part of a stencil")
    code = compile(tree, "stencil", "eval")

    def fn(s):
        cells = {f"_c{k}": s(*o, attr=a) for k, (a, o) in enumerate(found)}
        return eval(code, {"__builtins__": {}}, names | cells)  # noqa: S307  only the node kinds above

    return fn


def sql_stencil(spark: SparkSession, view: str, dims: tuple[str, ...], attrs: tuple[str, ...], text: str, **options) -> GridArray:
    """A stencil in text form over a table or view whose columns hold coordinates and attributes."""
    return GridArray.from_cells(spark.table(view), dims, attrs).apply(parse_stencil(text, attrs), **options)


def _sql_stencil(spark, d):
    tables.emb2d(spark, d).df.createOrReplaceTempView("haloframe_emb2d")
    return sql_stencil(spark, "haloframe_emb2d", ("i", "j"), ("v",), "v[0,0] * 4 - v[-1,0] - v[1,0] - v[0,-1] - v[0,1]").df


_add("sql_stencil", _sql_stencil, stencil_sql("emb2d", st.poisson(2)))
_add("chunk_boxes", lambda spark, d: spark.createDataFrame([(c, lo[0], hi[0], lo[1], hi[1]) for c, (lo, hi) in enumerate(BoxPlan(tables.emb2d(spark, d).space.sizes, (125, 16)).boxes())], "cid long, i0 long, i1 long, j0 long, j1 long"),
     "SELECT a * 4 + b AS cid, a * 125 AS i0, least((SELECT max(vec_id) + 1 FROM embeddings), a * 125 + 125) AS i1, b * 16 AS j0, b * 16 + 16 AS j1 FROM range(CAST(ceil((SELECT max(vec_id) + 1 FROM embeddings) / 125) AS BIGINT)) x(a), range(4) y(b)")
