"""Removal of every byte under a 400-byte string that starts elsewhere too, by suffix sorting of what may repeat.

1. Every text is read once; the owning grams of its 400-byte windows are counted across the corpus by a count-min
   sketch (see ``anchored``), which never counts too low.
2. Texts with a gram that may occur twice are read again. Each suspected run of windows is cut out with its context of
   less than 750 bytes; equal contexts under one gram collapse to one that counts as often.
3. The distinct contexts of a gram meet in one task. They are parsed into phrases at local minima of small grams, which
   equal windows share, and the string of phrases is suffix-sorted by linear grouping (``suffix_array``). Two windows
   are equal if their phrases lie in one class of suffixes with as many phrases in common, and the bytes before the
   first and after the last phrase boundary agree. Every equality of windows comes from the sort.
   A gram whose contexts exceed ``GROUP_BYTES`` is dealt anew: its windows are parted by where in them the gram lies,
   and each part goes by the bytes that all its windows have in common, as a gram of its own. Parts grow narrower until
   each is small enough, in the end a single place, so no task ever holds an unbounded group.
4. The flagged starts go back to their documents, which are cut.

Edge cases. Null and empty texts, and texts under 400 bytes, lose nothing. Repeated rows count as two places each.
All copies go alike. Matches never cross documents. An empty table gives an empty result. Very long texts are whole in
one worker at a time.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from haloframe.llm.anchored import KEYS, Windows, anchor_table, examine, suspected_runs, with_keys
from haloframe.llm.rolling import BYTE_VALUES, Spans, mix64, window_minima
from haloframe.llm.scratch import materialize, release
from haloframe.llm.suffix_array import common_prefixes, suffix_array

WINDOW = Windows("bytes", length=400, gram=50)
#: Contexts under one gram that one task may sort; larger groups are dealt anew, in parts of so many places of the gram.
GROUP_BYTES = 4 << 20
PARTS = (44, 1)
#: Contexts sorted together (whole groups).
BATCH_BYTES = 2 << 20
#: Phrases end at the least gram of PHRASE_GRAM bytes among PHRASE_SPAN neighbours.
PHRASE_GRAM, PHRASE_SPAN = 4, 64

_U = np.uint64


def _ranges(first: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All of first[i], first[i] + 1, ... (count[i] of them), and the i of each."""
    owner = np.repeat(np.arange(len(first)), count)
    return np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count) + first[owner], owner


def repeated_windows(contexts: list[bytes], weights: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(mask, owner): whether each window of the contexts occurs twice, a context counting ``weights`` times."""
    body = np.frombuffer(b"".join(contexts), np.uint8)
    sizes = np.array([len(c) for c in contexts], np.int64)
    bases = np.cumsum(sizes) - sizes
    spans = Spans(BYTE_VALUES[body])
    least = window_minima(spans.fixed(PHRASE_GRAM), PHRASE_SPAN)
    reach = PHRASE_GRAM + PHRASE_SPAN - 1
    at, of = _ranges(bases, sizes - reach + 1)
    cuts = least[at]
    new = np.ones(len(cuts), bool)
    new[1:] = (cuts[1:] != cuts[:-1]) | (of[1:] != of[:-1])
    cuts, of = cuts[new], of[new]
    last = np.ones(len(cuts), bool)
    last[:-1] = of[1:] != of[:-1]
    phrase_end = np.append(cuts[1:], len(body))
    hashes = spans.hash(cuts, np.where(last, cuts, phrase_end))
    _, symbols = np.unique(hashes, return_inverse=True)
    symbols = np.where(last, len(cuts) + of, symbols)  # the end of each context is a symbol of its own
    order = suffix_array(symbols)
    shared = common_prefixes(symbols, order)
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))

    starts, owner = _ranges(bases, sizes - length + 1)
    first, final = least[starts], least[starts + length - reach]
    a, b = np.searchsorted(cuts, first), np.searchsorted(cuts, final)
    phrases = b - a
    classes = np.empty(len(starts), np.int64)
    for m in np.unique(phrases):
        mine = phrases == m
        classes[mine] = np.cumsum(shared < m)[rank[a[mine]]]
    key = mix64(spans.hash(starts, first)) ^ mix64(spans.hash(final, starts + length) + _U(1))
    key = mix64(key + mix64(classes.astype(_U) * _U(1 << 16) + phrases.astype(_U)))
    _, same = np.unique(key, return_inverse=True)
    return np.bincount(same, weights[owner])[same] > 1, owner


def _sort_contexts(length: int):
    schema = pa.schema([("gram", pa.int64()), ("ch", pa.int64()), ("starts", pa.list_(pa.int32())), ("ends", pa.list_(pa.int32()))])

    def flags(rows: list[tuple]) -> pa.RecordBatch:
        weights = np.array([min(r[2], 2) for r in rows], np.int64)
        mask, owner = repeated_windows([r[3] for r in rows], weights, length)
        out = []
        first = np.searchsorted(owner, np.arange(len(rows) + 1))
        for i, r in enumerate(rows):
            edge = np.diff(np.concatenate(([0], mask[first[i] : first[i + 1]].astype(np.int8), [0])))
            up = np.flatnonzero(edge == 1)
            if len(up):
                out.append((r[0], r[1], up.tolist(), (np.flatnonzero(edge == -1) - 1).tolist()))
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), schema)] if out else [pa.array([], f.type) for f in schema], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                if size >= BATCH_BYTES and row[0] != held[-1][0]:
                    yield flags(held)
                    held, size = [], 0
                held.append(row)
                size += len(row[3])
        if held:
            yield flags(held)

    return run


def _parted(length: int, gram_size: int, places: int):
    """Contexts cut into parts: windows in which the gram lies at places [c, c + 1) * ``places``, for every c."""
    names = ["gram", "ch", "n", "part", "shift", "pos", "ctx"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for gram, ch, n, pos, ctx in zip(*(c.to_pylist() for c in batch.columns)):
                hashes = Spans(BYTE_VALUES[np.frombuffer(ctx, np.uint8)])
                last = len(ctx) - length  # windows start at 0 to last, the gram lies at pos - start in them
                for c in range(max(0, pos - last) // places, pos // places + 1):
                    lo, hi = max(0, pos - (c + 1) * places + 1), min(last, pos - c * places)
                    left, right = pos - c * places, pos - (c + 1) * places + 1 + length  # in all windows of the part
                    a, b = max(left, 0), min(max(right, pos + gram_size), len(ctx))
                    key = mix64(hashes.hash(np.array([a]), np.array([b])) + _U(gram % (1 << 64)) * _U(3) + _U(c))
                    out.append((gram, ch, n, int(key.view(np.int64)[0]), lo, pos - lo, ctx[lo : hi + length]))
            kinds = [pa.int64()] * 4 + [pa.int32()] * 2 + [pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)] if out else [pa.array([], k) for k in kinds], names=names)

    return run


def flagged_contexts(distinct: DataFrame, windows: Windows, group_bytes: int = GROUP_BYTES, parts: tuple[int, ...] = PARTS) -> DataFrame:
    """(gram, ch, starts, ends): repeated windows of each distinct context (gram, ch, n, pos, ctx), as inclusive ranges."""
    ddl = "gram bigint, ch bigint, starts array<int>, ends array<int>"
    groups = distinct.groupBy("gram").agg(F.sum("n").alias("places"), F.sum(F.length("ctx")).alias("bytes")).where("places > 1")
    groups = materialize(groups.select(F.col("gram").alias("gram_"), "bytes"), "groups")
    small = groups.where(f"bytes <= {group_bytes}") if parts else groups
    sized = distinct.join(small.select("gram_"), F.col("gram") == F.col("gram_"), "left_semi")
    dealt = sized.select("gram", "ch", "n", "ctx").repartition("gram").sortWithinPartitions("gram")
    out = dealt.mapInArrow(_sort_contexts(windows.length), ddl)
    large = groups.where(f"bytes > {group_bytes}")
    if not parts or large.isEmpty():
        return out
    cut = distinct.join(large, F.col("gram") == F.col("gram_"), "left_semi").select("gram", "ch", "n", "pos", "ctx")
    cut = cut.mapInArrow(_parted(windows.length, windows.gram, parts[0]), "gram bigint, ch bigint, n bigint, part bigint, shift int, pos int, ctx binary")
    cut = materialize(cut.withColumn("part_ch", F.xxhash64("ctx")), "parts")
    inner = cut.groupBy(F.col("part").alias("gram"), F.col("part_ch").alias("ch")).agg(F.sum("n").alias("n"), F.first("pos").alias("pos"), F.first("ctx").alias("ctx"))
    found = flagged_contexts(materialize(inner, "contexts"), windows, group_bytes, parts[1:])
    found = found.select(F.col("gram").alias("g"), F.col("ch").alias("c"), "starts", "ends")
    back = cut.select("gram", "ch", "part", "part_ch", "shift").join(found, (F.col("part") == F.col("g")) & (F.col("part_ch") == F.col("c")))
    moved = [F.transform(x, lambda v: v + F.col("shift")).alias(x) for x in ("starts", "ends")]
    return out.unionByName(back.select("gram", "ch", *moved))


def _plain(text: bytes) -> tuple:
    return len(text), 0, 0, hashlib.sha256(text).hexdigest()


def remove_repeats(docs: DataFrame, windows: Windows = WINDOW, keep_text: bool = False, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of ``docs`` (doc_id, text), and kept_text if asked for."""
    length = windows.length
    schema = pa.schema([("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())] + [("kept_text", pa.binary())] * keep_text)
    suspects = suspected_runs(anchor_table(docs, windows))

    def detail(values, of_doc, anchors, run) -> dict:
        first, last = int(anchors.first[run]), int(anchors.last[run])
        return {"gram": int(anchors.gram[run]), "first": first - int(of_doc[anchors.doc[run]]), "size": last - first + length, "pos": int(anchors.at[run]) - first}

    kind = pa.struct([("gram", pa.int64()), ("first", pa.int32()), ("size", pa.int32()), ("pos", pa.int32())])
    examined = examine(docs, suspects, windows, lambda t: (*_plain(t), t)[: 4 + keep_text], schema, detail, kind)
    open_ = examined.where(F.col("body").isNotNull())

    def contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "th", "gram", "first", "pos", "ctx"]
        for batch in batches:
            for i in range(batch.num_rows):
                doc_id, th, body, runs = (c[i].as_py() for c in batch.columns)
                n = len(runs)
                cols = [pa.array([doc_id] * n, pa.int64()), pa.array([th] * n, pa.int64()), pa.array([r["gram"] for r in runs], pa.int64()), pa.array([r["first"] for r in runs], pa.int32()), pa.array([r["pos"] for r in runs], pa.int32()), pa.array([body[r["first"] : r["first"] + r["size"]] for r in runs], pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, names=names)

    ctx = open_.select(*KEYS, "body", "runs").mapInArrow(contexts, "doc_id bigint, th bigint, gram bigint, first int, pos int, ctx binary").withColumn("ch", F.xxhash64("ctx"))
    distinct = materialize(ctx.groupBy("gram", "ch").agg(F.count(F.lit(1)).alias("n"), F.first("pos").alias("pos"), F.first("ctx").alias("ctx")), "contexts")
    flagged = flagged_contexts(distinct, windows, group_bytes).select(F.col("gram").alias("gram_"), F.col("ch").alias("ch_"), "starts", "ends")
    hit = ctx.drop("ctx", "pos").join(flagged, (F.col("gram") == F.col("gram_")) & (F.col("ch") == F.col("ch_")))
    shift = lambda c: F.flatten(F.collect_list(F.transform(c, lambda x: x + F.col("first"))))
    per_doc = hit.groupBy(*KEYS).agg(shift("starts").alias("starts"), shift("ends").alias("ends"))
    per_doc = per_doc.select(F.col("doc_id").alias("doc_id_"), F.col("th").alias("th_"), "starts", "ends")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out_schema = pa.schema([("doc_id", pa.int64()), *schema])
        for batch in batches:
            rows = []
            for doc_id, body, starts, ends in zip(*(c.to_pylist() for c in batch.columns)):
                n, gone, spans, kept = len(body), 0, 0, body
                if starts:
                    delta = np.zeros(n + 1, np.int64)
                    np.add.at(delta, np.array(starts, np.int64), 1)
                    np.add.at(delta, np.array(ends, np.int64) + length, -1)
                    mask = np.cumsum(delta[:n]) > 0
                    spans = int(mask[0]) + int(np.count_nonzero(mask[1:] & ~mask[:-1]))
                    kept = np.frombuffer(body, np.uint8)[~mask].tobytes()
                    gone = n - len(kept)
                rows.append((doc_id, n, gone, spans, hashlib.sha256(kept).hexdigest(), kept)[: 5 + keep_text])
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), out_schema)] if rows else [pa.array([], f.type) for f in out_schema], schema=out_schema)

    ddl = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string" + ", kept_text binary" * keep_text
    done = with_keys(open_.select(*KEYS, "body"), per_doc, "left").select("doc_id", "body", "starts", "ends").mapInArrow(cut, ddl)
    return examined.where(F.col("body").isNull()).select("doc_id", *schema.names).unionByName(done)


def op9_suffix_array_dedup(spark, sf_dir: str) -> DataFrame:
    return remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
