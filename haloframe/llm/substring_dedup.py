"""Substring dedup on word windows behind a count-min prefilter.

1. The first pass reads every text and lists the owning grams of its windows (see ``anchored``).
2. A count-min sketch counts the grams; every partition makes sketches, which are merged slice by slice (``anchored``).
   A window's count is at most its gram's, and that at most the estimate, so no repeated window is lost. Counting grams
   instead of windows keeps the sketch at seven in a hundred of the items.
3. Documents with a gram estimated twice or more are read again; their suspected windows are hashed, equal runs of
   windows collapse to one, and the windows of distinct runs under one gram are grouped exactly, by gram and a 64-bit
   hash of the window.
4. Every word under a window that occurs twice goes, all occurrences alike, judged on the input.

Edge cases. Null and empty texts, and texts shorter than a window, lose nothing. Repeated rows count as two places, so
both lose all windows. Ties cannot arise: all copies go. Extra columns are ignored. An empty table gives an empty result.
Very long texts are whole in one worker at a time.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from haloframe.llm.anchored import KEYS, Windows, anchor_table, covered, examine, suspected_runs, with_keys
from haloframe.llm.rolling import Spans
from haloframe.llm.scratch import materialize, release

WINDOW = Windows("words", length=35, gram=8)


def _plain(text: bytes) -> tuple:
    words = text.split()
    return len(words), 0, hashlib.sha256(b" ".join(words)).hexdigest(), None


def _schema(keep_text: bool) -> pa.Schema:
    return pa.schema([("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string())] + [("kept_text", pa.binary())] * keep_text)


def flag_windows(distinct: DataFrame) -> DataFrame:
    """(gram_, run_hash_, js): the windows of each distinct run that occur twice or more in all.

    ``distinct`` has gram, run_hash, n (how often the run occurs) and windows (their 64-bit hashes, back to back). Equal
    windows meet in a pre-aggregated count by gram and hash, never as rows of one task.
    """
    names = ["gram", "w", "run_hash", "j", "weight"]

    def expand(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            windows = batch.column(3).to_pylist()
            sizes = np.array([len(w) // 8 for w in windows], np.int64)
            hashes = np.frombuffer(b"".join(windows), "<i8")
            owner = np.repeat(np.arange(len(sizes)), sizes)
            first = np.cumsum(sizes) - sizes
            gram, run, n = (c.to_numpy(zero_copy_only=False) for c in batch.columns[:3])
            cols = [gram[owner], hashes, run[owner], (np.arange(len(owner)) - first[owner]).astype(np.int32), np.minimum(n, 2)[owner].astype(np.int32)]
            yield pa.RecordBatch.from_arrays(list(map(pa.array, cols)), names=names)

    windows = distinct.select("gram", "run_hash", "n", "windows").mapInArrow(expand, "gram bigint, w bigint, run_hash bigint, j int, weight int")
    counts = windows.groupBy("gram", "w").agg(F.sum("weight").alias("total")).where("total > 1").select(F.col("gram").alias("g"), F.col("w").alias("w_"))
    flagged = windows.join(materialize(counts, "repeated"), (F.col("gram") == F.col("g")) & (F.col("w") == F.col("w_")), "left_semi")
    return flagged.groupBy(F.col("gram").alias("gram_"), F.col("run_hash").alias("run_hash_")).agg(F.collect_list("j").alias("js"))


def repeated_starts(examined: DataFrame) -> DataFrame:
    """(doc_id_, th_, starts): word numbers at which a repeated window starts, per document."""
    runs = examined.where(F.col("body").isNotNull()).select(*KEYS, F.explode("runs").alias("r")).select(*KEYS, "r.*")
    distinct = materialize(runs.groupBy("gram", "run_hash").agg(F.count(F.lit(1)).alias("n"), F.first("windows").alias("windows")), "runs")
    owners = materialize(distinct.groupBy("gram").agg(F.count(F.lit(1)).alias("k")).select(F.col("gram").alias("gram_"), "k"), "owners")
    shared = distinct.join(owners.where("k > 1"), F.col("gram") == F.col("gram_"), "left_semi")
    # a run alone under its gram shares windows with its equals only, so its own count is that of all its windows
    alone = distinct.where("n > 1").join(owners.where("k = 1"), F.col("gram") == F.col("gram_"), "left_semi")
    whole = F.sequence(F.lit(0), (F.length("windows") / 8 - 1).cast("int")).alias("js")
    flagged = flag_windows(shared).unionByName(alone.select(F.col("gram").alias("gram_"), F.col("run_hash").alias("run_hash_"), whole))
    same = (F.col("gram") == F.col("gram_")) & (F.col("run_hash") == F.col("run_hash_"))
    hit = runs.select(*KEYS, "gram", "run_hash", "first").join(flagged, same)
    starts = F.flatten(F.collect_list(F.transform("js", lambda j: j + F.col("first"))))
    return hit.groupBy(*KEYS).agg(starts.alias("starts")).select(F.col("doc_id").alias("doc_id_"), F.col("th").alias("th_"), "starts")


def dedup_substrings(docs: DataFrame, windows: Windows = WINDOW, keep_text: bool = False) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256) of ``docs`` (doc_id, text), and kept_text if asked for."""
    suspects = suspected_runs(anchor_table(docs, windows))
    length, schema = windows.length, _schema(keep_text)

    def detail(values, of_doc, anchors, run) -> dict:
        first, last = int(anchors.first[run]), int(anchors.last[run])
        hashes = Spans(values[first : last + length]).fixed(length)
        whole = Spans(hashes).fixed(len(hashes))
        return {"gram": int(anchors.gram[run]), "run_hash": int(whole.view(np.int64)[0]), "first": first - int(of_doc[anchors.doc[run]]), "windows": hashes.astype("<u8").tobytes()}

    def plain(text: bytes) -> tuple:
        n, gone, digest, _ = _plain(text)
        return (n, gone, digest, b" ".join(text.split()))[: 3 + keep_text]

    kind = pa.struct([("gram", pa.int64()), ("run_hash", pa.int64()), ("first", pa.int32()), ("windows", pa.binary())])
    examined = examine(docs, suspects, windows, plain, schema, detail, kind)
    starts = repeated_starts(examined)
    open_ = with_keys(examined.where(F.col("body").isNotNull()).select(*KEYS, "body"), starts, "left").select("doc_id", "body", "starts")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out_schema = pa.schema([("doc_id", pa.int64()), *schema])
        for batch in batches:
            rows = []
            for doc_id, body, at in zip(*(c.to_pylist() for c in batch.columns)):
                words = body.split()
                n = len(words)
                if at:
                    gone = covered(np.array(at, np.int64), length, n)
                    words = [w for w, g in zip(words, gone.tolist()) if not g]
                kept = b" ".join(words)
                rows.append((doc_id, n, n - len(words), hashlib.sha256(kept).hexdigest(), kept)[: 4 + keep_text])
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), out_schema)] if rows else [pa.array([], f.type) for f in out_schema], schema=out_schema)

    cols = ["doc_id", *schema.names]
    ddl = "doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string" + ", kept_text binary" * keep_text
    return examined.where(F.col("body").isNull()).select(*cols).unionByName(open_.mapInArrow(cut, ddl))


def op10_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return dedup_substrings(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
