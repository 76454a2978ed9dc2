"""Toxicity by multiple-instance learning: sentences are scored, documents are labelled, noisy-or ties them.

A sentence is toxic with probability sigmoid(bias + weights of its words); a document is toxic if one of its sentences
is: P = 1 - prod(1 - p_s). Only documents carry labels; the gradient of the document's likelihood shares the blame
among its sentences. Scoring reads whole texts and can name the offending sentences.

The model is fitted on the driver on a bounded sample of the labelled documents, whatever the size of the corpus: of each
class at most ``PER_CLASS`` whole texts, those of least hash, as long as they come to ``CLASS_CHARS`` characters together
(a text that would exceed the rest is passed over). Classes are weighted back to their true shares. Documents whose crc32(doc_id) mod 4 is 2 are held out and never seen in training.

Edge cases. Null and empty texts have no sentence: score 0. Conflicting labels of one doc_id: the larger one counts;
null labels are ignored. Different texts of one doc_id: the model is fitted on the one of least hash. Without a labelled document of each class the score is 0 everywhere. Repeated rows get equal
scores. Extra columns are ignored by ``score_documents``; empty tables give empty results.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from haloframe.llm.scratch import materialize, release

#: Bound of the training sample, per class.
PER_CLASS = 4000
#: Bound of the sampled texts of a class together, in characters; texts are taken whole or not at all.
CLASS_CHARS = 32_000_000
#: Besides itself, a word stands for its beginnings of these lengths (marked by a hyphen), which inflected forms share.
BEGINNINGS = (4, 5, 6)
#: Words whose weight one worker remembers.
MEMO_WORDS = 300_000
#: A word or beginning enters the model if toxic training documents hold it this often, and so many standard deviations more often
#: than chance would have it.
LEAST_DOCS, LEAST_DEVIATION = 5, 6.0
EPOCHS = 120
RATE = 0.15
#: Pull of each weight towards its log-odds between the classes, against the mean loss of a document.
RIDGE = 1e-3
#: Score from which a document is predicted toxic.
THRESHOLD = 0.3

_sentence = re.compile(r"[^.!?\n]+")
_word = re.compile(r"\w+")


def features(word: str) -> list[str]:
    return [word] + [f"{word[:n]}-" for n in BEGINNINGS if len(word) > n]


class WordWeights(dict):
    """word -> summed weight of its features, remembered for a bounded number of words."""

    def __init__(self, weights: dict[str, float]):
        self.weights = weights

    def __missing__(self, word: str) -> float:
        total = sum(map(self.weights.get, features(word), repeat(0.0)))
        if len(self) < MEMO_WORDS:
            self[word] = total
        return total


@dataclass(frozen=True)
class Model:
    bias: float
    weights: dict[str, float]

    @cached_property
    def of_word(self) -> WordWeights:
        return WordWeights(self.weights)

    def sentence_scores(self, text: str) -> list[tuple[int, int, float]]:
        """(start, end, probability) of each sentence with a word."""
        out = []
        for m in _sentence.finditer(text):
            words = _word.findall(m[0].lower())
            if words:
                out.append((m.start(), m.end(), _sigmoid(self.bias + sum(map(self.of_word.__getitem__, words)))))
        return out

    def score(self, text: str) -> float:
        """Noisy-or over the sentences, summed in logarithms."""
        get, bias, total = self.of_word.__getitem__, self.bias, 0.0
        plain, flat = 0, math.log1p(math.exp(bias))
        for sentence in _sentence.findall(text.lower()):
            words = _word.findall(sentence)
            if words:
                z = sum(map(get, words))
                if z:
                    z += bias
                    total += z if z > 30 else math.log1p(math.exp(z))
                else:
                    plain += 1
        return -math.expm1(-(total + plain * flat))


def _sigmoid(z: float) -> float:
    return 1 / (1 + math.exp(-z)) if z > -700 else 0.0


def held_out(doc_id):
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def train(texts: list[str], toxic: list[int], class_weight: tuple[float, float] = (1.0, 1.0)) -> Model:
    """Fit by gradient steps with per-weight rates on the noisy-or likelihood of the documents."""
    split = [[w for s in _sentence.findall(t.lower()) if (w := _word.findall(s))] for t in texts]
    held = [Counter(w for doc, y in zip(split, toxic) if y == c for w in {f for x in {x for s in doc for x in s} for f in features(x)}) for c in (0, 1)]
    n = [toxic.count(0), toxic.count(1)]
    if not all(n):
        return Model(-700.0, {})
    share = n[1] / sum(n)
    index, odds = {}, []
    for w, k in sorted(held[1].items()):
        total = k + held[0][w]
        if k >= LEAST_DOCS and k - total * share >= LEAST_DEVIATION * math.sqrt(total * share * (1 - share)):
            index[w] = len(index)
            odds.append(math.log((k + 0.5) / (n[1] + 1)) - math.log((held[0][w] + 0.5) / (n[0] + 1)))
    flat, sizes, owner = [], [], []
    for d, doc in enumerate(split):
        for s in doc:
            ids = [index[f] for w in s for f in features(w) if f in index]
            flat += ids
            sizes.append(len(ids))
            owner.append(d)
    word = np.array(flat, np.int64)
    sentence = np.repeat(np.arange(len(sizes)), sizes)
    owner_, y = np.array(owner), np.array(toxic)
    weight = np.where(y == 1, class_weight[1], class_weight[0])
    weight = weight / weight.sum()
    start = np.array(odds)
    w, bias = start.copy(), -6.0
    mean, square, mean_b, square_b = np.zeros(len(w)), np.zeros(len(w)), 0.0, 0.0
    for step in range(1, EPOCHS + 1):
        z = bias + np.bincount(sentence, w[word], len(sizes))
        p = 1 / (1 + np.exp(-np.clip(z, -500, 500)))
        log_none = np.bincount(owner_, -np.logaddexp(0, z), len(y))
        some = np.maximum(-np.expm1(log_none), 1e-12)
        push = np.where(y == 1, -np.exp(log_none) / some, 1.0) * weight
        g = p * push[owner_]
        gw = np.bincount(word, np.repeat(g, sizes), len(w)) + RIDGE * (w - start)
        gb = g.sum()
        mean, square = 0.9 * mean + 0.1 * gw, 0.999 * square + 0.001 * gw * gw
        mean_b, square_b = 0.9 * mean_b + 0.1 * gb, 0.999 * square_b + 0.001 * gb * gb
        a, b = 1 - 0.9**step, 1 - 0.999**step
        w = w - RATE * (mean / a) / (np.sqrt(square / b) + 1e-8)
        bias -= RATE * (mean_b / a) / (math.sqrt(square_b / b) + 1e-8)
    return Model(float(bias), dict(zip(index, w.tolist())))


def distinct_texts(rows: list) -> list:
    """Rows without near copies of earlier ones of their class: half of eight least three-word hashes seen before."""
    factors = np.arange(1, 9, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) | np.uint64(1)
    seen: dict[int, set] = {0: set(), 1: set()}
    out = []
    for r in rows:
        words = _word.findall(r["text"].lower())
        grams = {zlib.crc32(" ".join(words[i : i + 3]).encode()) for i in range(max(1, len(words) - 2))}
        least = (np.array(list(grams), np.uint64)[:, None] * factors).min(axis=0)
        mine = set(enumerate(least.tolist()))
        old = seen[r["toxic"]]
        if len(mine & old) < 4:
            out.append(r)
        old |= mine
    return out


def fit(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS, class_chars: int = CLASS_CHARS) -> Model:
    """Train on a bounded sample of the labelled documents that are not held out."""
    usable = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    usable = usable.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    totals = {r["toxic"]: r["count"] for r in usable.where("toxic in (0, 1)").groupBy("toxic").count().collect()}
    order = F.xxhash64("doc_id")
    picked = [usable.where(F.col("toxic") == c).orderBy(order, "doc_id").limit(per_class) for c in (0, 1)]
    sample = picked[0].unionByName(picked[1]).select(F.col("doc_id").alias("id_"), "toxic")
    rows = docs.join(F.broadcast(sample), docs["doc_id"] == F.col("id_")).where("text <> ''").select("doc_id", "text", "toxic")
    # one row an id, so at most 2 * per_class of them, whatever the input
    one = materialize(rows.groupBy("doc_id", "toxic").agg(F.min_by("text", F.xxhash64("text")).alias("text")), "sample")
    sizes = one.select("doc_id", "toxic", F.length("text").alias("n"), F.xxhash64("doc_id").alias("h")).collect()
    left, taken = {0: class_chars, 1: class_chars}, []
    for r in sorted(sizes, key=lambda r: (r["h"], r["doc_id"])):
        if r["n"] <= left[r["toxic"]]:
            left[r["toxic"]] -= r["n"]
            taken.append(r["doc_id"])
    found = one.where(F.col("doc_id").isin(taken)).collect() if len(taken) < len(sizes) else one.collect()
    release(one)
    found = distinct_texts(sorted(found, key=lambda r: r["doc_id"]))
    count = Counter(r["toxic"] for r in found)
    share = tuple(totals.get(c, 0) / max(1, count.get(c, 0)) for c in (0, 1))
    return train([r["text"] for r in found], [r["toxic"] for r in found], share)


def score_documents(docs: DataFrame, model: Model, locate: float | None = None) -> DataFrame:
    """(doc_id, score), and with ``locate`` also ``offending``: sentences of that probability or more."""
    fields = [("doc_id", pa.int64()), ("score", pa.float64())]
    kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("score", pa.float64()), ("sentence", pa.string())]))
    schema = pa.schema(fields + [("offending", kind)] * (locate is not None))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [t.as_py() or "" for t in batch.column(1)]
            cols = [batch.column(0), pa.array(map(model.score, texts), pa.float64())]
            if locate is not None:
                found = [[{"start": a, "end": b, "score": p, "sentence": t[a:b]} for a, b, p in model.sentence_scores(t) if p >= locate] for t in texts]
                cols.append(pa.array(found, kind))
            yield pa.RecordBatch.from_arrays(cols, schema=schema)

    ddl = "doc_id bigint, score double" + ", offending array<struct<start:int,end:int,score:double,sentence:string>>" * (locate is not None)
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, ddl)


def op6_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    scored = score_documents(docs, fit(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
