"""Exact top-k inner products by norm buckets.

Vectors are ranked by length with a range exchange and cut into buckets of ``BUCKET`` rows, longest first. Every query
is first answered on the longest bucket, which fixes a score that its k-th answer reaches at least. A query then
visits only buckets whose longest vector can reach that score. Inside a bucket the local threshold, the score over the
product of the query's length and the bucket's longest, says how to prune: a high one calls for coordinates (each
vector's share of the query's largest coordinate must lie in the interval that the cosine allows), a low one for
lengths (the bucket is sorted, so a prefix remains). Survivors' products are verified in whole numbers.

Queries are ranked by the length that a candidate needs to reach their score and cut into blocks, so that the queries of
a block visit much the same buckets. Which buckets a block visits follows from the block's least need and the buckets'
longest vectors, a table of numbers; vectors travel only to the pairs of block and bucket in it. What travels back is at
most k rows a query and bucket.

Edge cases. Vectors that are null or hold null or non-finite components take no part. A query's own vec_id is left
out. Ties go to the smaller vec_id. Components beyond a long count as the nearest long, and products beyond a long as the
nearest one too; they rank by these scores. Shorter vectors count as padded by zeros. Fewer than k candidates: all. Repeated
rows of a vec_id are answers of their own; repeated queries are answered once. Empty tables give empty results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from haloframe.llm.scratch import materialize

#: Candidates of one bucket.
BUCKET = 4096
#: Queries of one block.
QUERY_BLOCK = 4096
#: Local threshold from which coordinates prune better than lengths.
COORDINATE_FROM = 0.6
#: Queries multiplied at a time.
STRIP = 256

_MOST = (1 << 63) - 1


def integer_components(embedding: Column, scale: int = 64) -> Column:
    return F.transform(embedding, lambda x: F.floor(F.lit(float(scale)) * x.cast("double")))


def usable(embedding: Column) -> Column:
    bad = F.exists(embedding, lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == float("inf")))
    return embedding.isNotNull() & ~F.coalesce(bad, F.lit(False))


def ranked(rows: DataFrame, order: list[Column], label: str) -> DataFrame:
    """``rows`` with ``rank``, 0, 1, ... in this order, from one range exchange and its partitions' counts."""
    dealt = rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("at", F.monotonically_increasing_id())
    dealt = materialize(dealt.select(*rows.columns, F.shiftright("at", 33).alias("part"), F.col("at").bitwiseAND((1 << 33) - 1).alias("pos")), label)
    upto = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = dealt.groupBy("part").count().select(F.col("part").alias("p"), F.coalesce(F.sum("count").over(upto), F.lit(0)).alias("base"))
    return dealt.join(sizes, F.col("part") == F.col("p")).select(*rows.columns, (F.col("base") + F.col("pos")).alias("rank"))


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    rows = column.to_pylist()
    width = max(map(len, rows), default=0)
    out = np.zeros((len(rows), width), np.int64)
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    return out


def _products(q: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Exact inner products: in floating point where every sum stays below 2**53, else in whole numbers."""
    width = min(q.shape[1], p.shape[1])
    q, p = q[:, :width], p[:, :width]
    if not width or not len(q) or not len(p):
        return np.zeros((len(q), len(p)), np.int64)
    a, b = (float(np.abs(x.astype(np.float64)).max()) for x in (q, p))
    if a * b * width < 1 << 53:
        return (q.astype(np.float64) @ p.astype(np.float64).T).astype(np.int64)
    if a * b * width < 1 << 62:
        return q @ p.T
    exact = q.astype(object) @ p.astype(object).T
    return np.clip(exact, -_MOST, _MOST).astype(np.int64)


def search_bucket(q: np.ndarray, floor: np.ndarray, own: np.ndarray, p: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query row, candidate row, score) of each query's best k in a bucket that reach ``floor`` (-inf: any)."""
    length_q, length_p = np.sqrt((q.astype(float) ** 2).sum(1)), np.sqrt((p.astype(float) ** 2).sum(1))
    order = np.argsort(-length_p, kind="stable")
    p, ids, length_p = p[order], ids[order], length_p[order]
    top = length_p[0]
    slack = 1 - 1e-9
    with np.errstate(divide="ignore", invalid="ignore"):
        local = np.where(length_q * top > 0, floor / (length_q * top), -np.inf)
        needed = np.where(length_q > 0, floor / length_q, -np.inf) * slack
    unit = np.divide(p, length_p[:, None], out=np.zeros(p.shape), where=length_p[:, None] > 0)
    rows, cols, scores = [], [], []

    def keep(at: np.ndarray, found: np.ndarray, candidates: np.ndarray) -> None:
        hit = (found >= floor[at][:, None]) & (ids[candidates][None, :] != own[at][:, None])
        r, c = np.nonzero(hit)
        if len(r):
            s = found[r, c]
            by = np.lexsort((ids[candidates][c], -s, r))
            r, c, s = r[by], c[by], s[by]
            first = np.searchsorted(r, np.arange(len(at)))
            best = np.arange(len(r)) - first[r] < k
            rows.append(at[r[best]]), cols.append(order[candidates[c[best]]]), scores.append(s[best])

    visited = local * slack <= 1
    by_length = np.flatnonzero(visited & (local < COORDINATE_FROM))
    for at in np.split(by_length, np.arange(STRIP, len(by_length), STRIP)) if len(by_length) else []:
        reach = int(np.searchsorted(-length_p, -needed[at].min(), "right"))
        if reach:
            keep(at, _products(q[at], p[:reach]), np.arange(reach))
    for i in np.flatnonzero(visited & (local >= COORDINATE_FROM)):
        reach = int(np.searchsorted(-length_p, -needed[i], "right"))
        t = min(1.0, local[i] * slack)
        f = int(np.abs(q[i]).argmax())
        share = q[i, f] / length_q[i]
        spread = np.sqrt(max(0.0, (1 - t * t) * (1 - share * share))) + 1e-9
        # the interval of this coordinate over unit vectors with cosine t or more
        low = -1.0 if -share >= t else t * share - spread
        high = 1.0 if share >= t else t * share + spread
        mine = unit[:reach, f] if f < p.shape[1] else np.zeros(reach)
        candidates = np.flatnonzero((mine >= low) & (mine <= high))
        if len(candidates):
            keep(np.array([i]), _products(q[i : i + 1], p[candidates]), candidates)
    if not rows:
        return (np.zeros(0, np.int64),) * 3
    return np.concatenate(rows), np.concatenate(cols), np.concatenate(scores)


def _meet(k: int):
    names = ["query_id", "vec_id", "score"]

    def run(queries: pa.Table, bucket: pa.Table) -> pa.Table:
        if not queries.num_rows or not bucket.num_rows:
            return pa.table([pa.array([], pa.int64())] * 3, names=names)
        own = queries.column("query_id").to_numpy()
        floor = np.array([-np.inf if x is None else float(x) for x in queries.column("floor").to_pylist()])
        ids = bucket.column("vec_id").to_numpy()
        r, c, s = search_bucket(_matrix(queries.column("v")), floor, own, _matrix(bucket.column("v")), ids, k)
        return pa.table([pa.array(own[r], pa.int64()), pa.array(ids[c], pa.int64()), pa.array(s, pa.int64())], names=names)

    return run


def _search(queries: DataFrame, candidates: DataFrame, k: int) -> DataFrame:
    """Queries (query_id, v, floor, block, bucket) against candidates (vec_id, v, block, bucket), group by group."""
    keys = ["block", "bucket"]
    return queries.groupBy(*keys).cogroup(candidates.groupBy(*keys)).applyInArrow(_meet(k), "query_id bigint, vec_id bigint, score bigint")


def top_k(vectors: DataFrame, queries: Column, k: int = 20, bucket: int = BUCKET) -> DataFrame:
    """(query_id, rank, vec_id, score) for the rows of ``vectors`` (vec_id, v) that ``queries`` selects, against all rows.

    ``v`` is an array of whole numbers.
    """
    norm2 = F.aggregate("v", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "v", norm2.alias("norm2"))
    base = materialize(ranked(rows, [F.col("norm2").desc(), F.col("vec_id")], "ranked"), "vectors")
    base = base.withColumn("bucket", F.expr(f"rank div {bucket}"))
    asked = base.where(queries).groupBy("vec_id").agg(F.max_by("v", "rank").alias("v"), F.max("norm2").alias("norm2"), F.max("rank").alias("rank"))
    asked = materialize(asked.select(F.col("vec_id").alias("query_id"), "v", "norm2", F.expr(f"rank div {20 * QUERY_BLOCK}").alias("block")), "asked")
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")

    def search(queries: DataFrame, pairs: DataFrame) -> DataFrame:
        to = pairs.select(F.col("block").alias("k"), F.col("bucket").alias("b"))
        left = queries.join(to, F.col("block") == F.col("k")).select("query_id", "v", "floor", "block", F.col("b").alias("bucket"))
        right = base.join(to, F.col("bucket") == F.col("b")).select("vec_id", "v", F.col("k").alias("block"), "bucket")
        return _search(left, right, k)

    first = asked.select("query_id", "v", F.lit(None).cast("long").alias("floor"), "block")
    started = materialize(asked.select("block", F.lit(0).cast("long").alias("bucket")).distinct(), "started")
    seeds = search(first, started).withColumn("n", F.row_number().over(best)).where(F.col("n") == k)
    floors = seeds.select(F.col("query_id").alias("q"), F.col("score").alias("floor"))
    # the length that a candidate needs; none where fewer than k answers are known or the score is not positive
    need = F.when(F.col("floor") > 0, F.col("floor") / F.sqrt("norm2")).otherwise(F.lit(0.0)).alias("need")
    ready = asked.join(floors, F.col("query_id") == F.col("q"), "left").select("query_id", "v", "floor", need)
    ready = ranked(ready, [F.col("need"), F.col("query_id")], "needs").withColumn("block", F.expr(f"rank div {QUERY_BLOCK}"))
    ready = materialize(ready.select("query_id", "v", "floor", "need", "block"), "queries")
    tops = materialize(base.groupBy("bucket").agg(F.sqrt(F.max("norm2")).alias("top")), "tops")
    last = F.lit(tops.agg(F.max("bucket")).first()[0] or 0).cast("long")
    blocks = ready.groupBy("block").agg(F.min("need").alias("least")).withColumn("b", F.explode(F.sequence(F.lit(0).cast("long"), last)))
    visited = blocks.join(tops, F.col("b") == F.col("bucket")).where(F.col("top") * F.lit(1 + 1e-9) >= F.col("least"))
    found = search(ready, materialize(visited.select("block", "bucket"), "visits"))
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op5_topk_search(spark, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").where(usable(F.col("embedding")) & F.col("vec_id").isNotNull())
    return top_k(rows.select("vec_id", integer_components(F.col("embedding")).alias("v")), F.col("vec_id") % 20 == 0)


SQL = {
    "op5_topk_search": """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
p AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.v, c.v)::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 20 = 0 AND q.vec_id <> c.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank FROM p)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 20"""
}
