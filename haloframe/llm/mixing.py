"""Mixing sources to target weights by Pareto order sampling.

Every source gets a target in words: its weight's share of the total, at most ``max_copies`` times its size, with what
is cut off shared again by weight (water-filling, solved in closed form on the one-row-per-source table). Inside a
source with target ratio t, document i is wanted e_i = t + a (x_i - mean x) times, where x_i in [0, 1] is a preference
and a = strength * min(t, max_copies - t), so that 0 <= e_i <= max_copies and the wanted words add up to the target.
Whole copies floor(e_i) are certain. The fraction p_i = e_i - floor(e_i) is the inclusion probability of one more
copy: documents are ranked by (u / (1 - u)) / (p / (1 - p)) with a u fixed by the document, and taken in that order
until the source's remaining words are used up, a sample of fixed size in words.

The order is never sorted as a whole: ranks are cut into ``BUCKETS`` bins, bin sums give the bin in which the budget
ends, and only that bin is sorted. All sums are of whole numbers, so reruns agree to the last bit.

Edge cases. Null text has size 0 and is never sampled beyond its certain copies. The null source comes last. Ties
of the rank (same doc_id and size) are taken or left together. Extra columns pass through ``mix``; empty tables give
empty results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from haloframe.llm.native import fresh, words
from haloframe.llm.scratch import materialize

WEIGHTS = (5, 2, 1)
MAX_COPIES = 3
#: Bins of the sampling order; a source's last bin holds about one row in BUCKETS.
BUCKETS = 4096
#: Share of the room around the mean that the preference may use.
STRENGTH = 0.5
#: Words at which the default preference for longer documents reaches one half.
HALF_SIZE = 200
SEED = "mix"
#: The plan has one row per source and is broadcast only up to this many; beyond, the join shuffles.
BROADCAST_SOURCES = 10_000


def preference(size: Column) -> Column:
    """0 to 1000, growing with the size of a document."""
    return F.floor(size * 1000 / (size + HALF_SIZE)).cast("long")


def uniform(doc_id: Column, size: Column) -> Column:
    """A number in (0, 1) fixed by the document's id, its size and the seed; 52 bits of an MD5 digest."""
    digest = F.md5(F.concat_ws(":", F.coalesce(doc_id.cast("string"), F.lit("")), size.cast("string"), F.lit(SEED)))
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("long").cast("double") + 0.5) / float(2**52)


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_copies: int = MAX_COPIES) -> DataFrame:
    """One row per source: its size, weight and target. ``sizes`` has source, size and x (the preference)."""
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.sum(F.col("size") * F.col("x")).alias("sx"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*map(F.lit, weights)), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int"))
    per = per.withColumn("weight", weight.cast("long"))
    every = Window.partitionBy()
    full = Window.orderBy(F.col("source_size") / F.col("weight"), F.col("source").asc_nulls_last())
    per = per.withColumns(
        {
            "place": F.row_number().over(full),
            "left": F.sum("source_size").over(every) - F.coalesce(F.sum(F.col("source_size") * max_copies).over(full.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)),
            "weight_left": F.sum("weight").over(full.rowsBetween(0, Window.unboundedFollowing)),
        }
    )
    open_ = F.col("left") * F.col("weight") < F.col("source_size") * max_copies * F.col("weight_left")
    first = F.min(F.when(open_, F.struct("place", "left", "weight_left"))).over(every)
    target = F.when(first.isNull() | (F.col("place") < first["place"]), (F.col("source_size") * max_copies).cast("double")).otherwise(
        F.col("weight").cast("double") * first["left"] / first["weight_left"]
    )
    return per.select("source", "source_size", "sx", "weight", target.alias("target"))


def _wanted(plan: dict[str, Column], size: Column, x: Column, max_copies: int) -> Column:
    ratio = F.when(plan["source_size"] > 0, plan["target"] / plan["source_size"]).otherwise(F.lit(0.0))
    room = F.least(ratio, F.lit(float(max_copies)) - ratio) * STRENGTH
    mean = F.when(plan["source_size"] > 0, plan["sx"].cast("double") / plan["source_size"]).otherwise(F.lit(0.0))
    return F.least(F.greatest(ratio + room * ((x - mean) / 1000.0), F.lit(0.0)), F.lit(float(max_copies)))


def _rank(p: Column, u: Column) -> Column:
    return F.when(p > 0, (u / (F.lit(1.0) - u)) * ((F.lit(1.0) - p) / p))


def mixing_plan(slim: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_copies: int = MAX_COPIES) -> DataFrame:
    """One row per source: targets and ``end_bin`` and ``cutoff``: an extra copy goes to ranks in earlier bins and up to the cutoff (-1: none).

    ``slim`` has source, size, x and u, one row per document.
    """
    targets = materialize(source_targets(slim, weights, max_copies), "mix-targets")
    t = targets.withColumnRenamed("source", "source_")
    joined = slim.join(t, slim["source"].eqNullSafe(t["source_"]))
    plan = {c: F.col(c) for c in ("source_size", "sx", "target")}
    ranked = joined.withColumn("e", _wanted(plan, F.col("size"), F.col("x"), max_copies))
    ranked = ranked.withColumns({"sure": F.floor("e"), "q": _rank(F.col("e") - F.floor("e"), F.col("u"))})
    ranked = ranked.withColumn("bin", F.floor(F.col("q") / (F.col("q") + 1) * BUCKETS))
    ranked = ranked.select("source", "size", "sure", "q", "bin", "target")
    bins = ranked.groupBy("source", "bin").agg(
        F.sum("size").alias("words"), F.sum(F.col("size") * F.col("sure")).alias("sure_words"), F.first("target").alias("target")
    )
    mine = Window.partitionBy("source")
    upto = mine.orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    bins = bins.withColumn("rest", F.col("target") - F.sum("sure_words").over(mine)).where(F.col("bin").isNotNull())
    bins = bins.withColumn("before", F.coalesce(F.sum("words").over(upto), F.lit(0)))
    last = bins.where(F.col("before") <= F.col("rest")).groupBy("source").agg(F.max(F.struct("bin", "before", "rest")).alias("end"))
    last = last.select(F.col("source").alias("source_"), "end.*").withColumnRenamed("bin", "end_bin")
    inside = ranked.join(last, ranked["source"].eqNullSafe(last["source_"]) & (ranked["bin"] == last["end_bin"])).drop("source_")
    order = Window.partitionBy("source").orderBy("q", "size").rowsBetween(Window.unboundedPreceding, 0)
    inside = inside.withColumn("upto", F.col("before") + F.sum("size").over(order))
    taken = inside.where(2 * F.col("upto") - F.col("size") <= 2 * F.col("rest"))
    at = taken.groupBy("source").agg(F.max("q").alias("cut")).withColumnRenamed("source", "source_c")
    ends = last.select(F.col("source_").alias("source_f"), "end_bin")
    out = targets.join(at, targets["source"].eqNullSafe(at["source_c"]), "left").join(ends, targets["source"].eqNullSafe(ends["source_f"]), "left")
    return out.select(*targets.columns, F.coalesce("cut", F.lit(-1.0)).alias("cutoff"), F.coalesce("end_bin", F.lit(-1)).alias("end_bin"))


def slim_table(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    size = F.size(words(docs[text])).cast("long")
    df = docs.select(docs[doc_id].alias("doc_id"), docs[source].alias("source"), size.alias("size"))
    return df.withColumns({"x": preference(F.col("size")), "u": uniform(F.col("doc_id"), F.col("size"))})


def _copies(df: DataFrame, plan: DataFrame, source: str, size: Column, x: Column, u: Column, names: dict[str, str], max_copies: int) -> DataFrame:
    p = plan.select(*[F.col(c).alias(names[c]) for c in plan.columns])
    if plan.count() <= BROADCAST_SOURCES:
        p = F.broadcast(p)
    out = df.join(p, df[source].eqNullSafe(p[names["source"]]))
    e = _wanted({c: F.col(names[c]) for c in ("source_size", "sx", "target")}, size, x, max_copies)
    q = _rank(e - F.floor(e), u)
    extra = (F.floor(q / (q + 1) * BUCKETS) < F.col(names["end_bin"])) | (q <= F.col(names["cutoff"]))
    return out.withColumn(names["copies"], (F.floor(e) + F.coalesce(extra.cast("long"), F.lit(0))).cast("long"))


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_copies: int = MAX_COPIES, doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """``docs`` with ``copies``: how often the mix takes each document. Explode it to get the mixed corpus."""
    slim = materialize(slim_table(docs, doc_id, text, source), "mix-slim")
    plan = materialize(mixing_plan(slim, weights, max_copies), "mix-plan")
    keys = [*plan.columns, "copies", "size"]
    names = dict(zip(keys, ["copies" if k == "copies" else n for k, n in zip(keys, fresh(docs, *[f"_mix_{k}" for k in keys]))]))
    names["copies"] = fresh(docs, "copies")[0]
    sized = docs.withColumn(names["size"], F.size(words(docs[text])).cast("long"))
    size = F.col(names["size"])
    out = _copies(sized, plan, source, size, preference(size), uniform(F.col(doc_id), size), names, max_copies)
    return out.select(*docs.columns, names["copies"])


def op7_mixing_sources(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    slim = materialize(slim_table(docs), "mix-slim")
    plan = materialize(mixing_plan(slim), "mix-plan")
    names = {c: f"{c}_" if c == "source" else c for c in plan.columns} | {"copies": "copies"}
    out = _copies(slim, plan, "source", F.col("size"), F.col("x"), F.col("u"), names, MAX_COPIES)
    return out.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))


_SQL = f"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size FROM documents),
s AS (SELECT *, floor(size * 1000 / (size + {HALF_SIZE}))::BIGINT AS x,
  (('0x' || substr(md5(coalesce(doc_id::VARCHAR, '') || ':' || size || ':{SEED}'), 1, 13))::BIGINT::DOUBLE + 0.5) / {float(2**52)!r} AS u FROM d),
p AS (SELECT source, sum(size)::BIGINT AS ss, sum(size * x)::BIGINT AS sx FROM s GROUP BY source),
w AS (SELECT *, ([5, 2, 1])[((row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 + 1)::INT]::BIGINT AS weight FROM p),
f AS (SELECT *, row_number() OVER o AS place,
  (sum(ss) OVER () - coalesce(sum(3 * ss) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT AS rest,
  (sum(weight) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::BIGINT AS wl FROM w WINDOW o AS (ORDER BY ss / weight, source ASC NULLS LAST)),
k AS (SELECT *, min(CASE WHEN rest * weight < 3 * ss * wl THEN place END) OVER () AS first FROM f),
t AS (SELECT source, ss, sx, CASE WHEN first IS NULL OR place < first THEN (3 * ss)::DOUBLE
   ELSE weight::DOUBLE * (SELECT rest FROM k WHERE place = first) / (SELECT wl FROM k WHERE place = first) END AS target FROM k),
e AS (SELECT s.*, t.ss, t.target, CASE WHEN ss > 0 THEN target / ss ELSE 0.0::DOUBLE END AS ratio, CASE WHEN ss > 0 THEN sx::DOUBLE / ss ELSE 0.0::DOUBLE END AS mean
  FROM s JOIN t ON s.source IS NOT DISTINCT FROM t.source),
g AS (SELECT *, least(greatest(ratio + (least(ratio, 3.0::DOUBLE - ratio) * {STRENGTH}::DOUBLE) * ((x - mean) / 1000.0::DOUBLE), 0.0::DOUBLE), 3.0::DOUBLE) AS e FROM e),
q AS (SELECT *, floor(e)::BIGINT AS sure, CASE WHEN e - floor(e) > 0 THEN (u / (1.0::DOUBLE - u)) * ((1.0::DOUBLE - (e - floor(e))) / (e - floor(e))) END AS q FROM g),
c AS (SELECT *, target - sum(size * sure) OVER (PARTITION BY source)::BIGINT AS budget,
   sum(CASE WHEN q IS NULL THEN 0 ELSE size END) OVER (PARTITION BY source ORDER BY q ASC NULLS LAST, size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::BIGINT AS upto FROM q),
m AS (SELECT source, max(q) AS cut FROM c WHERE q IS NOT NULL AND 2 * upto - size <= 2 * budget GROUP BY source)
SELECT doc_id, size, ss AS source_size, target, (size * (sure + CASE WHEN q <= cut THEN 1 ELSE 0 END))::BIGINT AS taken
FROM c LEFT JOIN m ON c.source IS NOT DISTINCT FROM m.source"""

SQL = {"op7_mixing_sources": _SQL}
