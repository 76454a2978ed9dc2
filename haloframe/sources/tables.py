"""Given tables and other file formats, and the arrays they stand for."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from haloframe.array import GridArray
from haloframe.space import GridSpace


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_cells(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """Cells from CSV, JSON, ORC or Parquet with a given schema; nothing is inferred."""
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def write_cells(df: DataFrame, path: str, fmt: str) -> None:
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)


def _cents(c):
    return F.round(c * 100).cast("long")


EPOCH = "2024-01-01"


def event_seq(spark, d):
    df = load(spark, d, "events").select(F.col("event_id").alias("i"), F.col("value").alias("v"))
    return GridArray.from_cells(df, ("i",), ("v",))


def _extent(df: DataFrame, index: str) -> int:
    """Size of an axis that starts at zero, from the data."""
    row = df.agg(F.min(index).alias("lo"), F.max(index).alias("hi")).first()
    if row["lo"] is not None and row["lo"] < 0:
        raise ValueError(f"{index} {row['lo']} lies before {EPOCH}")
    return int(row["hi"] or 0) + 1


def event_hourly(spark, d):
    hour = F.floor((F.unix_timestamp(F.date_trunc("hour", F.col("ts").cast("timestamp"))) - F.unix_timestamp(F.lit(EPOCH).cast("timestamp"))) / 3600).cast("long")
    df = load(spark, d, "events").groupBy(hour.alias("h")).agg(F.count(F.lit(1)).alias("n"), F.sum(_cents(F.col("value"))).alias("cents"))
    arr = GridArray(df, GridSpace(("h",), (_extent(df, "h"),)), ("n", "cents")).densify(0)
    return GridArray(arr.df.select("h", F.col("cents").cast("double").alias("v")), arr.space, ("v",))


def order_seq(spark, d):
    df = load(spark, d, "orders").select(F.col("o_orderkey").alias("i"), F.col("o_totalprice").alias("v"))
    return GridArray.from_cells(df, ("i",), ("v",))


def emb2d(spark, d):
    return GridArray.from_array_column(load(spark, d, "embeddings"), "vec_id", "embedding", (64,), ("i", "j"))


def emb3d(spark, d):
    return GridArray.from_array_column(load(spark, d, "embeddings"), "vec_id", "embedding", (8, 8), ("i", "r", "c"))


def ship_supp(spark, d):
    month = ((F.year("l_shipdate") - 1995) * 12 + F.month("l_shipdate") - 1).cast("long")
    df = load(spark, d, "lineitem").groupBy(month.alias("m"), F.col("l_suppkey").alias("s"))
    df = df.agg(F.sum("l_quantity").alias("u"), F.sum(_cents(F.col("l_extendedprice"))).cast("double").alias("w"))
    return GridArray.from_cells(df, ("m", "s"), ("u", "w"))


def price_cube(spark, d):
    coords = [(F.col("l_quantity") - 1).cast("long").alias("q"), F.round(F.col("l_discount") * 100).cast("long").alias("d"), F.round(F.col("l_tax") * 100).cast("long").alias("t")]
    df = load(spark, d, "lineitem").groupBy(*coords).agg(F.sum(_cents(F.col("l_extendedprice"))).alias("cents"))
    arr = GridArray(df, GridSpace(("q", "d", "t"), (50, 11, 9)), ("cents",)).densify(0)
    return GridArray(arr.df.select("q", "d", "t", F.col("cents").cast("double").alias("v")), arr.space, ("v",))


def event_cube(spark, d, dense: bool = True):
    """Cents by event type, user and day; a type that is unknown or missing is refused."""
    place = F.array_position(F.array(*map(F.lit, EVENT_TYPES)), F.col("event_type"))
    unknown = F.raise_error(F.concat(F.lit("unknown event type: "), F.coalesce("event_type", F.lit("none")))).cast("long")
    kind = F.when(place > 0, place - 1).otherwise(unknown)
    day = F.datediff(F.col("ts").cast("date"), F.lit(EPOCH).cast("date")).cast("long")
    df = load(spark, d, "events").groupBy(kind.alias("e"), F.col("user_id").alias("usr"), day.alias("day")).agg(F.sum(_cents(F.col("value"))).alias("cents"))
    arr = GridArray(df, GridSpace(("e", "usr", "day"), (len(EVENT_TYPES), _extent(df, "usr"), _extent(df, "day"))), ("cents",))
    arr = arr.densify(0) if dense else arr
    return GridArray(arr.df.select("e", "usr", "day", F.col("cents").cast("double").alias("v")), arr.space, ("v",))


#: Event types in order of their names.
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def particles(spark, d):
    n = int(load(spark, d, "embeddings").agg(F.max("vec_id")).first()[0]) + 1
    x = ((F.col("p_partkey") * 37) % ((n - 1) * 16)) / 16
    y = ((F.col("p_size") * 5) % 112).cast("double") / 16
    z = (F.round(F.col("p_retailprice") * 10).cast("long") % 112) / 16
    return load(spark, d, "part").select(F.col("p_partkey").alias("id"), x.alias("x"), y.alias("y"), z.alias("z"))


def synthetic(spark, sizes):
    """Whole numbers in a closed form of the linear position; any size."""
    return GridArray.from_function(spark, sizes, lambda lin: (lin * 7919) % 10007)


#: DuckDB definitions of the same arrays: (SQL, dimensions, attributes).
SQL = {
    "event_seq": ("SELECT event_id AS i, value AS v FROM events", ("i",), ("v",)),
    "event_hourly": (
        "SELECT g.h, coalesce(x.v, 0.0::DOUBLE) AS v FROM (SELECT unnest(range((SELECT max(datediff('hour', TIMESTAMP '2024-01-01', ts)) + 1 FROM events))) AS h) g LEFT JOIN (SELECT datediff('hour', TIMESTAMP '2024-01-01', ts) AS h, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS DOUBLE) AS v FROM events GROUP BY 1) x USING (h)",
        ("h",), ("v",),
    ),
    "order_seq": ("SELECT o_orderkey AS i, o_totalprice AS v FROM orders", ("i",), ("v",)),
    "emb2d": ("SELECT vec_id AS i, unnest(range(64)) AS j, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings", ("i", "j"), ("v",)),
    "emb3d": ("SELECT i, j // 8 AS r, j % 8 AS c, v FROM (SELECT vec_id AS i, unnest(range(64)) AS j, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings)", ("i", "r", "c"), ("v",)),
    "ship_supp": (
        "SELECT CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS BIGINT) AS m, l_suppkey AS s, sum(l_quantity) AS u, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS DOUBLE) AS w FROM lineitem GROUP BY 1, 2",
        ("m", "s"), ("u", "w"),
    ),
    "price_cube": (
        "SELECT g.q, g.d, g.t, coalesce(x.v, 0.0::DOUBLE) AS v FROM (SELECT k // 99 AS q, (k // 9) % 11 AS d, k % 9 AS t FROM range(4950) r(k)) g LEFT JOIN (SELECT CAST(l_quantity - 1 AS BIGINT) AS q, CAST(round(l_discount * 100) AS BIGINT) AS d, CAST(round(l_tax * 100) AS BIGINT) AS t, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS DOUBLE) AS v FROM lineitem GROUP BY 1, 2, 3) x USING (q, d, t)",
        ("q", "d", "t"), ("v",),
    ),
    "event_cube": (
        "SELECT g.e, g.usr, g.day, coalesce(x.v, 0.0::DOUBLE) AS v FROM (SELECT e.e, u.usr, unnest(range((SELECT max(datediff('day', DATE '2024-01-01', CAST(ts AS DATE))) + 1 FROM events))) AS day FROM (SELECT unnest(range(5)) AS e) e, (SELECT unnest(range((SELECT max(user_id) + 1 FROM events))) AS usr) u) g LEFT JOIN (SELECT list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type)::BIGINT - 1 AS e, user_id AS usr, datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS day, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS DOUBLE) AS v FROM events GROUP BY 1, 2, 3) x USING (e, usr, day)",
        ("e", "usr", "day"), ("v",),
    ),
}

ARRAYS = {"event_seq": event_seq, "event_hourly": event_hourly, "order_seq": order_seq, "emb2d": emb2d, "emb3d": emb3d, "ship_supp": ship_supp, "price_cube": price_cube, "event_cube": event_cube}
