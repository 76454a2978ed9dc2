"""Shortest-pack-first packing of token sequences over the histogram of lengths.

Documents are tokenized once and cut at multiples of the capacity. The lengths' histogram (at most ``capacity`` bins)
goes to the driver, where lengths are placed longest first, each onto the open pattern with the shortest content, and
whole counts at a time: what is built is a short list of patterns with counts, however many documents there are. The
pieces then get a rank among those of their length, and rank intervals join them to their pattern's sequences.

A sequence counts as padded to ``capacity`` unless its content is a power of two already.

Edge cases. Null and empty texts are one piece holding just the end id. Repeated rows are packed each. An empty table
gives an empty result. Extra columns do not matter: the result has one row per piece, not per document. Very long
texts give many pieces; ranks of one length are counted in ``BUCKETS`` groups so that no task sorts all full pieces.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from haloframe.llm.scratch import materialize
from haloframe.llm.tokens import VOCABULARY, encoder

CAPACITY = 1024
END_ID = 0
#: Groups in which pieces of one length are ranked.
BUCKETS = 4096

PIECES = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint"


def cut_documents(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str = VOCABULARY, keep_ids: bool = False) -> DataFrame:
    """One row per piece of at most ``capacity`` ids: doc_id, start, length, ids_crc32, doc_tokens (and ids)."""
    fields = [(c, pa.int64()) for c in ("doc_id", "start", "length", "ids_crc32", "doc_tokens")]
    schema = pa.schema(fields + [("ids", pa.binary())] * keep_ids)
    end = END_ID.to_bytes(4, "little")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(vocabulary)
        for batch in batches:
            rows: list[tuple] = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                ids = enc.document(text.as_py() or "") + end
                n = len(ids) // 4
                for start in range(0, n, capacity):
                    part = ids[4 * start : 4 * (start + capacity)]
                    rows.append((doc_id, start, len(part) // 4, zlib.crc32(part), n, part)[: 5 + keep_ids])
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), schema)] if rows else [pa.array([], f.type) for f in schema], schema=schema)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(cut, PIECES + ", ids binary" * keep_ids)


def pack_histogram(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, tuple[int, ...]]]:
    """(count, lengths) patterns, each of at most ``capacity``: shortest-pack-first over the histogram."""
    by_room: list[list[tuple[int, tuple[int, ...]]]] = [[] for _ in range(capacity + 1)]
    widest = 0  # no pattern has more room than this
    for length in range(capacity, 0, -1):
        todo = histogram.get(length, 0)
        while todo:
            while widest and not by_room[widest]:
                widest -= 1
            room, (count, pattern) = (widest, by_room[widest].pop()) if widest >= length else (capacity, (todo, ()))
            used = min(count, todo)
            if count > used:
                by_room[room].append((count - used, pattern))
            by_room[room - length].append((used, (*pattern, length)))
            widest = max(widest, room - length)
            todo -= used
    return [x for patterns in by_room for x in patterns]


def slots(patterns: list[tuple[int, tuple[int, ...]]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, end rank, first sequence, offset): pieces of ranks [first, end) open consecutive sequences."""
    out, taken, sequence = [], {}, 0
    for count, pattern in patterns:
        offset = 0
        for length in pattern:
            at = taken.get(length, 0)
            out.append((length, at, at + count, sequence, offset))
            taken[length] = at + count
            offset += length
        sequence += count
    return out


def ranked_by_length(pieces: DataFrame) -> DataFrame:
    """``pieces`` with ``rank``, 0, 1, ... among the pieces of each length, counted group by group."""
    keyed = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(BUCKETS)))
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    counts = keyed.groupBy("length", "bucket").agg(F.count(F.lit(1)).alias("n"))
    bases = counts.select(F.col("length").alias("l"), F.col("bucket").alias("b"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    mine = Window.partitionBy("length", "bucket").orderBy("doc_id", "start", "ids_crc32")
    ranked = keyed.withColumn("rank", F.row_number().over(mine) - 1)
    joined = ranked.join(bases, (F.col("length") == F.col("l")) & (F.col("bucket") == F.col("b")))
    return joined.select(*pieces.columns, (F.col("rank") + F.col("base")).alias("rank"))


def pack(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str = VOCABULARY, keep_ids: bool = False) -> DataFrame:
    """Pieces of ``docs`` (doc_id, text) with their sequence_id and offset there."""
    pieces = materialize(cut_documents(docs, capacity, vocabulary, keep_ids), "pieces")
    histogram = {r["length"]: r["count"] for r in pieces.groupBy("length").count().collect()}  # at most ``capacity`` rows
    table = slots(pack_histogram(histogram, capacity))
    spark = docs.sparkSession
    places = spark.createDataFrame(table, "l bigint, first bigint, end bigint, sequence bigint, offset bigint")
    ranked = ranked_by_length(pieces)
    # the slots number a few for each of at most ``capacity`` lengths, whatever the input
    hit = ranked.join(F.broadcast(places), (F.col("length") == F.col("l")) & (F.col("rank") >= F.col("first")) & (F.col("rank") < F.col("end")))
    return hit.select(*pieces.columns, (F.col("sequence") + F.col("rank") - F.col("first")).alias("sequence_id"), "offset")


def op4_packing(spark, sf_dir: str) -> DataFrame:
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
