"""Quality rules: a threshold table compiled into one Spark projection.

Every measure is a built-in expression over the whole text, so the operator is one narrow stage: no shuffle, no
user function, cost linear in the characters (a per-document sort of three-word windows aside).

Edge cases. A null or empty text has no words; all counts are 0, ratios are 0 and the document fails the length rule.
Repeated rows are judged one by one. Extra columns pass through; measure names that clash get a trailing underscore.
An empty table gives an empty table.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from haloframe.llm.native import BLANK, fresh, let, words

#: Frequent function words of the four languages of the corpus.
STOP_WORDS = (
    "the of and to in is that for it as was with on by at from are this be or an "
    "der die das und den von zu mit sich des auf ist im dem nicht ein eine als "
    "de la le les et des en un une du que est pour dans qui sur par au pas "
    "el los las una por con para del se como es al lo"
).split()

#: Characters counted as symbols.
SYMBOLS = "#*$%&|<>"


@dataclass(frozen=True)
class Rule:
    """``measure`` must lie in [low, high]; a bound of None is open."""

    measure: str
    low: float | None = None
    high: float | None = None

    def holds(self, value: Column) -> Column:
        ok = F.lit(True)
        if self.low is not None:
            ok = ok & (value >= F.lit(float(self.low)))
        if self.high is not None:
            ok = ok & (value <= F.lit(float(self.high)))
        return ok


#: The first two are the base of the contract; the rest are this operator's own thresholds.
BASE_RULES = (Rule("n_words", low=50), Rule("repeat_percent", high=50))
RULES = (
    Rule("mean_word_chars", low=2, high=16),
    Rule("symbols_per_word", high=0.3),
    Rule("stop_words", low=2),
    Rule("dup_line_ratio", high=0.6),
    Rule("upper_ratio", high=0.6),
)


def repeated_window_words(tokens: Column, size: int = 3) -> Column:
    """Words covered by a ``size``-word window that occurs twice or more among ``tokens``.

    Words are hashed once, windows from their hashes. Where a window repeats, the windows are sorted with their positions
    and compared with both neighbours; the union of the repeated ones is then the sum of min(size, distance to the next
    repeated window).
    """

    def covered(starts: Column) -> Column:
        n = F.size(starts)
        gaps = F.transform(starts, lambda p, i: F.when(i + 1 < n, F.least(F.get(starts, i + 1) - p, F.lit(size))).otherwise(F.lit(size)))
        return F.aggregate(gaps, F.lit(0).cast("long"), lambda a, g: a + g)

    def repeated(pairs: Column) -> Column:
        same = F.filter(
            pairs,
            lambda x, i: (x["h"] == F.get(pairs, i + 1)["h"]) | ((i > 0) & (x["h"] == F.get(pairs, F.greatest(i - 1, F.lit(0)))["h"])),
        )
        return F.sort_array(F.transform(same, lambda x: x["p"]))

    def counted(windows: Column) -> Column:
        pairs = F.sort_array(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("p"))))
        # texts without a repeated window, which are most, need no sort
        return F.when(F.size(F.array_distinct(windows)) == F.size(windows), F.lit(0).cast("long")).otherwise(let(let(pairs, repeated), covered))

    def windows(h: Column) -> Column:
        return F.transform(F.sequence(F.lit(0), F.size(h) - size), lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(size)]))

    hashes = F.transform(tokens, lambda x: F.xxhash64(x))
    return F.when(F.size(tokens) > size, let(let(hashes, windows), counted)).otherwise(F.lit(0).cast("long"))


def count_of(body: Column, members: str) -> Column:
    """Characters of ``body`` in the character class ``members``; runs of all others are cut out in one scan."""
    return F.length(F.regexp_replace(body, f"[^{members}]+", "")).cast("long")


def measures(text: Column, tokens: Column) -> dict[str, Column]:
    """Counts over one text; ``tokens`` is the column of its words."""
    body = F.coalesce(text, F.lit(""))
    lines = F.filter(F.split(body, "\n"), lambda x: x.rlike(f"[^{BLANK}]"))
    return {
        "n_words": F.size(tokens).cast("long"),
        "word_chars": F.length(F.array_join(tokens, "")).cast("long"),
        "n_symbols": count_of(body, "".join(f"\\{c}" for c in SYMBOLS)),
        "n_dup_lines": let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
        "n_lines": F.size(lines).cast("long"),
        "n_upper": count_of(body, "A-Z"),
        "n_lower": count_of(body, "a-z"),
        "stop_words": F.size(F.array_intersect(tokens, F.array(*map(F.lit, STOP_WORDS)))).cast("long"),
    }


def ratio(a: Column, b: Column) -> Column:
    return F.when(b > 0, a.cast("double") / b).otherwise(F.lit(0.0))


def ratios(c: dict[str, Column]) -> dict[str, Column]:
    """What the rules bound, from the counts of :func:`measures`."""
    return {
        "n_words": c["n_words"],
        "repeat_percent": ratio(c["n_repeat_words"] * 100, c["n_words"]),
        "mean_word_chars": ratio(c["word_chars"], c["n_words"]),
        "symbols_per_word": ratio(c["n_symbols"], c["n_words"]),
        "stop_words": c["stop_words"],
        "dup_line_ratio": ratio(c["n_dup_lines"], c["n_lines"]),
        "upper_ratio": ratio(c["n_upper"], c["n_upper"] + c["n_lower"]),
    }


def quality_rules(
    docs: DataFrame, text: str = "text", rules: tuple[Rule, ...] = RULES, base: tuple[Rule, ...] = BASE_RULES
) -> DataFrame:
    """``docs`` with the measures, ``base_failed``, ``failed_rules`` (names) and ``kept``.

    ``kept`` is true if no rule of ``base`` and no rule of ``rules`` is broken. Runs as one projection per row.
    """
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_lines", "n_upper", "n_lower", "stop_words"]
    tok, rep, *out = fresh(docs, "tokens", "n_repeat_words", *names, "base_failed", "failed_rules", "kept")
    with_tokens = docs.withColumn(tok, words(docs[text]))
    counted = with_tokens.withColumns(
        dict(zip(out, measures(F.col(text), F.col(tok)).values())) | {rep: repeated_window_words(F.col(tok))}
    ).drop(tok)
    value = ratios({n: F.col(c) for n, c in zip(names, out)} | {"n_repeat_words": F.col(rep)})
    base_failed, failed, kept = out[-3:]
    broken = F.array_compact(F.array(*[F.when(~r.holds(value[r.measure]), F.lit(r.measure)) for r in base + rules]))
    return counted.withColumns(
        {base_failed: ~F.reduce(F.array(*[r.holds(value[r.measure]) for r in base]), F.lit(True), lambda a, x: a & x), failed: broken}
    ).withColumn(kept, F.size(failed) == 0)


def op1_quality_rules(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    cols = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return quality_rules(docs).select(*cols)


def _sql() -> str:
    stops = ", ".join(f"'{w}'" for w in dict.fromkeys(STOP_WORDS))
    return f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS body,
             regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
l AS (SELECT rid, list_filter(string_split(body, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS lines FROM d),
t AS (SELECT rid, unnest(range(1, len(w) - 1)) AS p, w FROM d WHERE len(w) >= 3),
g AS (SELECT rid, p, count(*) OVER (PARTITION BY rid, w[p], w[p + 1], w[p + 2]) AS c FROM t),
r AS (SELECT rid, count(DISTINCT q) AS n FROM (SELECT rid, unnest([p, p + 1, p + 2]) AS q FROM g WHERE c > 1) GROUP BY rid),
m AS (SELECT d.doc_id, len(w)::BIGINT AS n_words, length(translate(body, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13), ''))::BIGINT AS word_chars,
        length(regexp_replace(body, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
        (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, len(lines) AS n_lines,
        coalesce(r.n, 0)::BIGINT AS n_repeat_words,
        length(regexp_replace(body, '[^A-Z]', '', 'g')) AS up, length(regexp_replace(body, '[^a-z]', '', 'g')) AS low,
        len(list_intersect(w, [{stops}])) AS stops
      FROM d JOIN l USING (rid) LEFT JOIN r USING (rid))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed,
  NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words)
    AND word_chars::DOUBLE / n_words BETWEEN 2 AND 16 AND n_symbols::DOUBLE / n_words <= 0.3 AND stops >= 2
    AND (n_lines = 0 OR n_dup_lines::DOUBLE / n_lines <= 0.6) AND (up + low = 0 OR up::DOUBLE / (up + low) <= 0.6) AS kept
FROM m"""


SQL = {"op1_quality_rules": _sql()}
