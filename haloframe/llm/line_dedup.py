"""Line dedup by winnowing over line hashes, in Spark SQL functions alone.

A document is its sequence of non-blank lines. A run of them counts if it has ``WINDOW`` lines, or ``RUN_WORDS`` words
in however few lines, or is the whole of a document with fewer lines than a window (equal to another such document).
Every run of at most ``WINDOW`` lines that counts is a window, owned by its least line hash, so that a repeated window is
sure to share an owner with its copy. Owners are counted across the corpus; windows whose owner occurs once are done.
The rest reach out from the owner on both sides by all windows that it owns, and are joined to the first place of their
lines, which a hash over the whole window stands for: one fingerprint has different surroundings in different documents,
so that going out from the first place of the fingerprint alone would miss runs shared by later ones. Matched windows
that touch grow into runs, and every run that has an earlier place is deleted; the first place stays. Blank lines are
kept.

First means by (doc_id, text hash, line number); it is found by a pre-aggregated minimum, so frequent lines meet as
partial minima and not as rows of one task, and the join back is one that AQE splits.

Edge cases. Null texts stay null, blank ones as they are. Rows equal in doc_id and text are one document: they are
treated alike. Lines are compared as they stand. A null doc_id comes first. Extra columns pass through; columns added
here get underscores when they clash. Empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from haloframe.llm.native import BLANK, fresh, let, words
from haloframe.llm.scratch import materialize, release

#: Lines that must repeat in a row.
WINDOW = 3
#: Words from which fewer lines count too, be it one.
RUN_WORDS = 50


def full_lines(text: Column) -> Column:
    """The non-blank lines, in order."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: x.rlike(f"[^{BLANK}]"))


def line_hashes(text: Column) -> Column:
    """Hashes of the non-blank lines, in order."""
    return F.transform(full_lines(text), lambda x: F.xxhash64(x))


def counted_lines(text: Column, most: int) -> Column:
    """Structs (h, c) of the non-blank lines, in order: hash and number of words; ``most`` stands for more."""
    return F.transform(full_lines(text), lambda x: F.struct(F.xxhash64(x).alias("h"), F.least(F.size(words(x)), F.lit(most)).alias("c")))


def windows_of(hashes: Column, counts: Column, window: int, run_words: int) -> Column:
    """Structs (j, k, f, at, w): start, lines, owner, the owner's line number and the hash over all lines of each window."""

    def each(h: Column, starts: Column, k: int, *mark: Column) -> Column:
        def one(j: Column) -> Column:
            def owned(x: Column) -> Column:
                least = F.array_min(x)
                last = j + k - F.array_position(F.reverse(x), least).cast("int")  # the last of equal lines owns the window
                return F.struct(j.alias("j"), F.lit(k).alias("k"), least.alias("f"), last.alias("at"), F.xxhash64(F.lit(k), x, *mark).alias("w"))

            return let(F.slice(h, j + 1, k), owned)

        return F.transform(starts, one)

    def starts(k: int) -> Column:
        every = F.when(F.size(hashes) >= k, F.sequence(F.lit(0), F.size(hashes) - k)).otherwise(F.array().cast("array<int>"))
        if k == window:
            return every
        return let(counts, lambda n: F.filter(every, lambda j: sum((F.get(n, j + x) for x in range(1, k)), F.get(n, j)) >= run_words))

    def whole(h: Column, k: int) -> Column:
        return F.when(F.size(h) == k, F.array(F.lit(0))).otherwise(F.array().cast("array<int>"))

    def every(h: Column) -> Column:
        runs = [each(h, starts(k), k) for k in range(1, window + 1)]
        short = [each(h, whole(h, k), k, F.lit("whole")) for k in range(1, window)]
        return F.concat(*runs, *short)

    return let(hashes, every)


def repeated_lines(docs: DataFrame, window: int = WINDOW, run_words: int = RUN_WORDS) -> DataFrame:
    """(doc_id_, th_, lines): numbers of each document's non-blank lines that lie in a run with an earlier place."""
    text = F.coalesce(F.col("text"), F.lit(""))
    slim = docs.select("doc_id", F.xxhash64(text).alias("th"), counted_lines(F.col("text"), run_words).alias("l"))
    lines = materialize(slim.where(F.size("l") > 0), "lines")
    every = lines.distinct().select("doc_id", "th", windows_of(F.col("l.h"), F.col("l.c"), window, run_words).alias("ws"))
    owners = every.select("doc_id", "th", F.explode(F.array_distinct(F.transform("ws", lambda x: F.struct(x["f"].alias("f"), x["at"].alias("at"))))).alias("o"))
    often = owners.groupBy(F.col("o.f").alias("f")).count().where("count > 1").select(F.col("f").alias("f_"))
    found = every.select("doc_id", "th", F.explode("ws").alias("x")).select("doc_id", "th", "x.j", "x.k", "x.f", "x.w")
    often = materialize(often, "often")  # a side of its own exchange, so that a join on a frequent owner can be split
    found = materialize(found.join(often, F.col("f") == F.col("f_"), "left_semi").select("doc_id", "th", "j", "k", "w"), "windows")
    release(lines, often)
    place = F.struct("doc_id", "th", "j")
    first = found.groupBy("w").agg(F.min(place).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("w").alias("w_"), "first")
    later = found.join(first, F.col("w") == F.col("w_")).where(~place.eqNullSafe(F.col("first")))
    covered = F.array_distinct(F.flatten(F.collect_list(F.sequence(F.col("j"), F.col("j") + F.col("k") - 1))))
    return later.groupBy("doc_id", "th").agg(covered.alias("lines")).select(F.col("doc_id").alias("doc_id_"), F.col("th").alias("th_"), "lines")


def without(text: Column, ordinals: Column) -> Column:
    """``text`` without its non-blank lines of these numbers."""

    def cut(lines: Column) -> Column:
        numbers = F.filter(F.transform(lines, lambda x, i: F.when(x.rlike(f"[^{BLANK}]"), i)), lambda i: i.isNotNull())
        gone = let(numbers, lambda at: F.transform(ordinals, lambda o: F.get(at, o)))
        left = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), gone)
        return F.array_join(F.transform(left, lambda i: F.get(lines, i)), "\n")

    return let(F.split(text, "\n"), cut)


def dedup_lines(docs: DataFrame, window: int = WINDOW, run_words: int = RUN_WORDS) -> DataFrame:
    """``docs`` (doc_id, text and more) with text cut, and n_lines, n_removed_lines counted over non-blank lines."""
    n, gone, key = fresh(docs, "n_lines", "n_removed_lines", "_th")
    hit = repeated_lines(docs.select("doc_id", "text"), window, run_words)
    keyed = docs.withColumn(key, F.xxhash64(F.coalesce(F.col("text"), F.lit(""))))
    out = keyed.join(hit, keyed["doc_id"].eqNullSafe(hit["doc_id_"]) & (keyed[key] == hit["th_"]), "left")
    kept = F.when(F.col("lines").isNull(), F.col("text")).otherwise(without(F.col("text"), F.col("lines")))
    counted = F.size(line_hashes(F.col("text"))).cast("long")
    cols = [kept.alias(c) if c.lower() == "text" else out[c] for c in docs.columns]
    return out.select(*cols, counted.alias(n), F.coalesce(F.size("lines"), F.lit(0)).cast("long").alias(gone))


def op3_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = dedup_lines(docs)
    return out.select("doc_id", "n_lines", F.col("n_removed_lines").alias("n_removed"), F.md5(F.coalesce("text", F.lit("")).cast("binary")).alias("kept_md5"))


def _sql() -> str:
    word = "[^\\x20\\x09-\\x0D]+"

    def run(k: int) -> str:
        """Runs of k lines that count: whole windows, or enough words."""
        enough = "" if k == WINDOW else f" WHERE {' + '.join(f'c[j + {x}]' for x in range(k))} >= {RUN_WORDS}"
        lines = ", ".join(f"lines[nb[j + {x}]]" for x in range(k))
        return f"SELECT doc_id, 'run' AS kind, j, {k} AS k, [{lines}] AS w FROM (SELECT *, unnest(range(1, len(nb) - {k} + 2)) AS j FROM l){enough}"

    return f"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
b AS (SELECT doc_id, lines, list_filter(range(1, len(lines) + 1), lambda i: regexp_matches(lines[i], '{word}')) AS nb FROM d),
l AS (SELECT *, list_transform(nb, lambda i: len(regexp_extract_all(lines[i], '{word}'))) AS c FROM b),
w AS ({" UNION ALL ".join(run(k) for k in range(1, WINDOW + 1))}
  UNION ALL SELECT doc_id, 'whole', 1, len(nb), list_transform(nb, lambda i: lines[i]) FROM l WHERE len(nb) BETWEEN 1 AND {WINDOW - 1}),
r AS (SELECT doc_id, j, k FROM (SELECT doc_id, j, k, row_number() OVER (PARTITION BY kind, k, w ORDER BY doc_id, j) AS n FROM w) WHERE n > 1),
g AS (SELECT doc_id, list(DISTINCT o) AS gone FROM (SELECT doc_id, unnest(range(j, j + k)) AS o FROM r) GROUP BY doc_id)
SELECT l.doc_id, len(nb)::BIGINT AS n_lines, coalesce(len(gone), 0)::BIGINT AS n_removed,
  md5(array_to_string(list_transform(list_filter(range(1, len(lines) + 1), lambda i: NOT coalesce(list_contains(list_transform(gone, lambda o: nb[o]), i), false)), lambda i: lines[i]), chr(10))) AS kept_md5
FROM l LEFT JOIN g USING (doc_id)"""


SQL = {"op3_line_dedup": _sql()}
