"""Repeated fixed-length windows of whole texts, found through the least gram that each window owns.

A window that occurs twice has the same least gram in both places, so only windows whose gram occurs twice can repeat.
There is one run of windows per owning gram, some seven in a hundred of the windows, and only those grams are counted
across the corpus, by a count-min sketch. ``unit`` is "words" or "bytes".

The sketch has ``DEPTH`` rows of counters in slices of ``SLICE`` counters; their number follows the number of grams.
Each chunk of documents makes a sketch of its own, of which only counters in use are kept, saturated at two. Chunks'
sketches are merged slice by slice: a frequent gram reaches its slice once per chunk, however often it occurs. Back to
each chunk go its counters that reach two. A gram's estimate is the least of its counters and never below its count.

Documents are known by (doc_id, hash of the text): rows equal in both are interchangeable and get equal results, while
each still counts as a place of its own.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from haloframe.llm.rolling import BYTE_VALUES, Anchors, Words, chunks, lists, mix64, texts
from haloframe.llm.scratch import materialize, release

KEYS = ("doc_id", "th")
#: Rows of the sketch, counters of one slice (binary logarithm), and counters per gram and row.
DEPTH, SLICE, LOAD = 2, 22, 32
#: Grams from which a chunk of documents is closed.
CHUNK_GRAMS = 1 << 18

_U = np.uint64


@dataclass(frozen=True)
class Windows:
    unit: str
    length: int
    gram: int

    def parse(self, body: np.ndarray, offsets: np.ndarray) -> tuple[Anchors, np.ndarray, np.ndarray, Words | None]:
        """(anchors, unit values, first unit of each text, words) of consecutive texts."""
        words = Words(body, offsets) if self.unit == "words" else None
        values, of_doc = (words.hash, words.of_doc) if words else (BYTE_VALUES[body], offsets)
        return Anchors(values, of_doc, self.length, self.gram), values, of_doc, words


def keyed(docs: DataFrame) -> DataFrame:
    """(doc_id, th, body): the text as bytes, null as no bytes."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("th"), text.cast("binary").alias("body"))


def anchor_table(docs: DataFrame, windows: Windows) -> DataFrame:
    """(doc_id, th, chunk, grams): the owning grams of each document's runs, in order; documents without a window left out."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        chunk, held = TaskContext.get().partitionId() << 32, 0
        for batch in batches:
            for row, end, body, offsets in chunks(batch, "body"):
                a = windows.parse(body, offsets)[0]
                some = np.flatnonzero(np.diff(a.of_doc))
                part = batch.slice(row, end - row).select(list(KEYS)).take(pa.array(some))
                starts = np.append(a.of_doc[some], a.of_doc[-1])
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(np.full(len(some), chunk)), lists(a.gram, starts, pa.int64())], names=[*KEYS, "chunk", "grams"])
                held += len(a.gram)
                if held >= CHUNK_GRAMS:
                    chunk, held = chunk + 1, 0

    return materialize(keyed(docs).mapInArrow(emit, "doc_id bigint, th bigint, chunk bigint, grams array<bigint>"), "anchors")


def _counters(grams: np.ndarray, row: int, bits: int) -> np.ndarray:
    return mix64(grams.view(_U) + _U(0x9E3779B97F4A7C15 * (row + 1) % (1 << 64))) >> _U(64 - bits)


def _flat(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(values, owner of each) of a list column."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    sizes = np.diff(column.offsets.to_numpy()) if len(column) else np.zeros(0, np.int64)
    return column.flatten().to_numpy(zero_copy_only=False), np.repeat(np.arange(len(sizes)), sizes)


def suspected_runs(anchors: DataFrame, load: int = LOAD, slice_bits: int = SLICE) -> DataFrame:
    """(doc_id_, th_, runs): numbers of the runs whose gram the merged sketch counts twice or more, per document."""
    total = anchors.agg(F.sum(F.size("grams"))).first()[0] or 1
    bits = min(60, max(slice_bits, (load * total - 1).bit_length()))
    low = _U((1 << slice_bits) - 1)

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def close(chunk: int, grams: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
            values = np.concatenate(grams)
            for row in range(DEPTH):
                at, n = np.unique(_counters(values, row, bits), return_counts=True)
                where = at >> _U(slice_bits)
                first = np.flatnonzero(np.diff(where, prepend=where[:1] + _U(1)))
                inside, many = (at & low).astype("<u4"), n > 1
                rows = [(int(where[a]) * DEPTH + row, chunk, inside[a:b].tobytes(), many[a:b].tobytes()) for a, b in zip(first.tolist(), np.append(first[1:], len(at)).tolist())]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), (pa.int64(), pa.int64(), pa.binary(), pa.binary()))], names=["slice", "chunk", "counters", "many"])

        now, held = None, []
        for batch in batches:
            ids = batch.column(0).to_numpy()
            values, owner = _flat(batch.column(1))
            for chunk in dict.fromkeys(ids.tolist()):
                if chunk != now and held:
                    yield from close(now, held)
                    held = []
                now = chunk
                held.append(values[ids[owner] == chunk])
        if held:
            yield from close(now, held)

    def merge(group: pa.Table) -> pa.Table:
        counts = np.zeros(1 << slice_bits, np.uint8)
        sketches = [(chunk, np.frombuffer(c, "<u4"), np.frombuffer(m, bool)) for chunk, c, m in zip(*(group.column(k).to_pylist() for k in ("chunk", "counters", "many")))]
        for _, at, many in sketches:
            counts[at] = np.minimum(2, counts[at] + 1 + many)
        base = group.column("slice")[0].as_py() if group.num_rows else 0
        found = [(chunk, base, heavy.tobytes()) for chunk, at, _ in sketches if len(heavy := at[counts[at] > 1])]
        return pa.table([pa.array(c, k) for c, k in zip(zip(*found), kinds)] if found else [pa.array([], k) for k in kinds], names=["chunk", "slice", "counters"])

    kinds = [pa.int64(), pa.int64(), pa.binary()]
    sketches = anchors.select("chunk", "grams").mapInArrow(sketch, "slice bigint, chunk bigint, counters binary, many binary")
    heavy = sketches.groupBy("slice").applyInArrow(merge, "chunk bigint, slice bigint, counters binary")

    def look_up(rows: pa.Table, answers: pa.Table) -> pa.Table:
        grams, owner = _flat(rows.column("grams"))
        ok = np.ones(len(grams), bool)
        for row in range(DEPTH):
            mine = [(_U(s // DEPTH) << _U(slice_bits)) + np.frombuffer(c, "<u4").astype(_U) for s, c in zip(answers.column("slice").to_pylist(), answers.column("counters").to_pylist()) if s % DEPTH == row]
            ok &= np.isin(_counters(grams, row, bits), np.concatenate(mine)) if mine else False
        first = np.searchsorted(owner, np.arange(rows.num_rows))
        hit = np.flatnonzero(ok)
        some, starts = np.unique(owner[hit], return_index=True)
        runs = (hit - first[owner[hit]]).astype(np.int32)
        part = rows.select(list(KEYS)).take(pa.array(some, pa.int64()))
        cols = [*(c.combine_chunks() for c in part.columns), lists(runs, np.append(starts, len(hit)), pa.int32())]
        return pa.table(cols, names=["doc_id_", "th_", "runs"])

    answered = anchors.groupBy("chunk").cogroup(heavy.groupBy("chunk")).applyInArrow(look_up, "doc_id_ bigint, th_ bigint, runs array<int>")
    # rows equal in id and text have equal runs
    out = materialize(answered.where(F.size("runs") > 0).dropDuplicates(["doc_id_", "th_"]), "suspects")
    release(anchors)
    return out


def with_keys(left: DataFrame, right: DataFrame, how: str) -> DataFrame:
    """Join on the document keys; those of ``right`` end in an underscore and are dropped."""
    on = left["doc_id"].eqNullSafe(right["doc_id_"]) & (left["th"] == right["th_"])
    return left.join(right, on, how).drop("doc_id_", "th_")


def examine(
    docs: DataFrame,
    suspects: DataFrame,
    windows: Windows,
    plain: Callable[[bytes], tuple],
    plain_schema: pa.Schema,
    detail: Callable[[np.ndarray, np.ndarray, Anchors, int], list[tuple]],
    detail_schema: pa.DataType,
) -> DataFrame:
    """One row per document. Without suspected runs: ``plain`` of its text, body null. Else the body and its suspects.

    ``detail(values, of_doc, anchors, run)`` describes a suspected run; the result is written to the shared folder.
    """
    schema = pa.schema([("doc_id", pa.int64()), ("th", pa.int64()), *plain_schema, ("body", pa.binary()), ("runs", pa.list_(detail_schema))])
    width = len(plain_schema)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, end, body, offsets in chunks(batch, "body"):
                part = batch.slice(row, end - row)
                runs = part.column(3).to_pylist()
                with_runs = [i for i, r in enumerate(runs) if r]
                found: dict[int, list] = {}
                if with_runs:
                    a, values, of_doc, _ = windows.parse(*texts(part.take(pa.array(with_runs)), "body"))
                    for k, i in enumerate(with_runs):
                        base = int(a.of_doc[k])
                        found[i] = [detail(values, of_doc, a, base + r) for r in sorted(runs[i])]
                raw = body.tobytes()
                out = []
                for i, (doc_id, th) in enumerate(zip(part.column(0).to_pylist(), part.column(1).to_pylist())):
                    text = raw[offsets[i] : offsets[i + 1]]
                    out.append((doc_id, th, *([None] * width), text, found[i]) if i in found else (doc_id, th, *plain(text), None, None))
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), schema)], schema=schema)

    from pyspark.sql.pandas.types import from_arrow_schema

    out = materialize(with_keys(keyed(docs), suspects, "left").mapInArrow(emit, from_arrow_schema(schema)), "examined")
    release(suspects)
    return out


def covered(starts: np.ndarray, length: int, n: int) -> np.ndarray:
    """Mask of n units covered by windows of ``length`` at ``starts``."""
    delta = np.zeros(n + 1, np.int64)
    np.add.at(delta, starts, 1)
    np.add.at(delta, np.minimum(starts + length, n), -1)
    return np.cumsum(delta[:n]) > 0
