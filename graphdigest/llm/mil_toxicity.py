"""Toxicity by multiple-instance learning: sentences are scored, a document is toxic if any sentence is.

A document's probability is the noisy-or of its sentences' probabilities, so document labels train a sentence model,
which then locates the sentences to blame. The sentence model is logistic over words and word beginnings that toxic
training documents hold clearly more often than others.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphdigest.llm import common

#: Training documents of each class at most: those whose hashed key is smallest.
SAMPLE = 8_000
#: A feature has to lie in so many training documents, with so large a z score between the classes.
LEAST_DOCS, LEAST_Z = 3, 4.0
BEGINNINGS = (4, 5, 6, 7, 8)
STEPS, RATE, RIDGE = 400, 0.1, 1e-3
#: Feature counts that a task holds before it passes them on.
HELD = 400_000

SENTENCE = re.compile(r"[^.!?\n]+")
EDGES = "\"'()[]{}<>,;:.!?*#%&$|-_+=/\\"


def word_features(word: str) -> list[str]:
    """The word in lower case without punctuation at its ends, and its beginnings."""
    w = word.strip(EDGES).lower()
    return [w, *(f"{w[:n]}-" for n in BEGINNINGS if len(w) > n)] if w else []


def sentences(text: str | None) -> Iterator[tuple[int, int, list[str]]]:
    """Start, end and words of each sentence that has a word."""
    for m in SENTENCE.finditer(text or ""):
        words = m[0].split()
        if words:
            yield m.start(), m.end(), words


def softplus(z):
    return np.logaddexp(0, z)


@dataclass(frozen=True)
class SentenceModel:
    weights: dict[str, float]
    bias: float

    def scorer(self) -> "Scorer":
        return Scorer(self)


class Scorer:
    def __init__(self, model: SentenceModel):
        get = model.weights.get
        self.bias, self.plain = model.bias, math.log1p(math.exp(model.bias))
        self.words = common.Memo(lambda w: sum(get(f, 0.0) for f in word_features(w)), 400_000)

    def sentence_logits(self, text: str | None) -> Iterator[tuple[int, int, float]]:
        words = self.words
        for start, end, found in sentences(text):
            # a repeated word counts once
            yield start, end, self.bias + (sum(words[w] for w in set(found)) if any([words[w] for w in found]) else 0.0)

    def document(self, text: str | None) -> tuple[float, int, int]:
        """Noisy-or score, number of sentences, and index of the worst (-1: none)."""
        nothing, n, worst, at = 0.0, 0, -math.inf, -1
        for _, _, z in self.sentence_logits(text):
            nothing -= self.plain if z == self.bias else z + math.log1p(math.exp(-z)) if z > 0 else math.log1p(math.exp(z))
            if z > worst:
                worst, at = z, n
            n += 1
        return -math.expm1(nothing), n, at


@dataclass(frozen=True)
class Bags:
    """Training documents as flat arrays: label and number of sentences of each; of sentences with features, the
    document and the number of features; and the features themselves."""

    y: np.ndarray
    n: np.ndarray
    owner: np.ndarray
    sizes: np.ndarray
    feature: np.ndarray

    @staticmethod
    def of(docs: list[tuple[int, int, list[list[int]]]]) -> "Bags":
        """docs: label, number of sentences, features of those sentences that have any."""
        found = [(i, s) for i, d in enumerate(docs) for s in d[2]]
        flat = [f for _, s in found for f in s]
        return Bags(np.array([d[0] for d in docs], float), np.array([d[1] for d in docs], float), np.array([i for i, _ in found], np.int64), np.array([len(s) for _, s in found], np.int64), np.array(flat, np.int64))

    @cached_property
    def by_sentence(self) -> np.ndarray:
        """Where each sentence's features begin; none is empty."""
        return np.cumsum(self.sizes) - self.sizes

    @cached_property
    def by_feature(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The sentences of all features, feature by feature; the features that occur; where the sentences of each begin."""
        order = np.argsort(self.feature, kind="stable")
        present, starts = np.unique(self.feature[order], return_index=True)
        return np.repeat(np.arange(len(self.owner)), self.sizes)[order], present, starts


def loss_and_gradient(bags: Bags, w: np.ndarray, b: float) -> tuple[float, np.ndarray]:
    """Mean log-likelihood of the labels less the ridge, and its derivatives by the weights and the bias (last)."""
    docs, n_features = len(bags.y), len(w)
    sentence, present, starts = bags.by_feature  # sums over runs cost less than sums by index, and are the same each step
    empty = bags.n - np.bincount(bags.owner, minlength=docs)
    z = b + (np.add.reduceat(w[bags.feature], bags.by_sentence) if len(bags.owner) else np.zeros(0))
    none = np.minimum(-np.bincount(bags.owner, softplus(z), minlength=docs) - empty * softplus(b), -1e-9)  # log of no toxic sentence
    pull = np.where(bags.y > 0, -np.exp(none) / -np.expm1(none), 1.0)  # d likelihood / d none
    dz = -pull[bags.owner] / (1 + np.exp(-z))
    pulls = np.zeros(n_features)
    if len(present):
        pulls[present] = np.add.reduceat(dz[sentence], starts)
    grad = np.r_[pulls / docs - RIDGE * w / max(n_features, 1), (dz.sum() - (pull * empty).sum() / (1 + math.exp(-b))) / docs]
    value = np.where(bags.y > 0, np.log(-np.expm1(none)), none).mean() - RIDGE * (w**2).sum() / (2 * max(n_features, 1))
    return float(value), grad


def fit_noisy_or(bags: Bags, n_features: int) -> tuple[np.ndarray, float]:
    """Weights (not negative) and bias that make the labels likeliest under the noisy-or."""
    w, b = np.full(n_features, 1.0), -5.0
    first, second = np.zeros(n_features + 1), np.zeros(n_features + 1)
    for t in range(1, STEPS + 1):
        grad = loss_and_gradient(bags, w, b)[1]
        first, second = 0.9 * first + 0.1 * grad, 0.999 * second + 0.001 * grad**2
        move = RATE * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.999**t)) + 1e-9)
        w, b = np.maximum(w + move[:-1], 0.0), min(b + move[-1], -1.0)
    return w, float(b)


def held_out(key: Column) -> Column:
    """Rows that are never learned from: the checksum of the key as text is divisible by 5."""
    return F.coalesce(F.crc32(key.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def _counted(batches):
    """Documents of each class that hold a feature, summed over what the task has read so far."""
    seen: tuple[Counter, Counter] = (Counter(), Counter())

    def passed():
        keys = list(seen[0].keys() | seen[1].keys())
        out = pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), *(pa.array([c[k] for k in keys], pa.int64()) for c in seen)], names=["feature", "clean", "toxic"])
        for c in seen:
            c.clear()
        return out

    for part, texts in common.slices(batches, "t"):
        for y, text in zip(part.column(1).to_pylist(), texts):
            seen[y].update({f for w in set((text or "").split()) for f in word_features(w)})
            if len(seen[0]) + len(seen[1]) > HELD:
                yield passed()
    yield passed()


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "toxic") -> SentenceModel:
    """Fitted to at most SAMPLE labelled documents of each class that aren't held out."""
    one = labels.where(F.col(key).isNotNull() & F.col(label).isNotNull()).groupBy(F.col(key).alias("lk")).agg(F.max(label).cast("int").alias("y")).where(~held_out(F.col("lk")))
    order = F.xxhash64(F.col("lk").cast("string"))
    chosen = one.where("y = 1").orderBy(order, "lk").limit(SAMPLE).unionByName(one.where("y = 0").orderBy(order, "lk").limit(SAMPLE))
    sample = common.durable(docs.select(F.col(key).alias("k"), F.col(text).alias("t")).join(F.broadcast(chosen), F.col("k") == F.col("lk")).groupBy("k").agg(F.max("t").alias("t"), F.max("y").alias("y")).select("t", "y"))
    size = {r["y"]: r["n"] for r in sample.groupBy("y").agg(F.count("*").alias("n")).collect()}
    n0, n1 = size.get(0, 0), size.get(1, 0)
    if not n0 or not n1:
        return SentenceModel({}, -6.0)
    total = sample.mapInArrow(_counted, "feature string, clean long, toxic long").groupBy("feature").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    pooled = (F.col("clean") + F.col("toxic")) / (n0 + n1)
    z = (F.col("toxic") / n1 - F.col("clean") / n0) / F.sqrt(pooled * (1 - pooled) * (1 / n0 + 1 / n1) + 1e-12)
    best = total.where(F.col("toxic") >= LEAST_DOCS).withColumn("z", z).where(F.col("z") >= LEAST_Z).select("feature")
    number = {f: i for i, f in enumerate(sorted(r["feature"] for r in best.collect()))}  # words of the bounded sample

    def bagged(batches):
        find = common.Memo(lambda w: [number[f] for f in word_features(w) if f in number])
        for part, texts in common.slices(batches, "t"):
            n, bags = zip(*(_bags(text, find) for text in texts))
            sizes = [[len(x) for x in b] for b in bags]
            flat = [[f for x in b for f in x] for b in bags]
            yield pa.RecordBatch.from_arrays([part.column(1).cast(pa.int32()), pa.array(n, pa.int64()), pa.array(sizes, pa.list_(pa.int32())), pa.array(flat, pa.list_(pa.int32()))], names=["y", "n", "sizes", "found"])

    rows = sample.mapInArrow(bagged, "y int, n long, sizes array<int>, found array<int>").toArrow().combine_chunks()
    sizes, found = (rows[c].combine_chunks() for c in ("sizes", "found"))
    w, b = fit_noisy_or(Bags(rows["y"].to_numpy().astype(float), rows["n"].to_numpy().astype(float), np.repeat(np.arange(len(sizes)), sizes.value_lengths().to_numpy()), sizes.flatten().to_numpy(), found.flatten().to_numpy()), len(number))
    return SentenceModel({f: float(w[i]) for f, i in number.items() if w[i] > 1e-3}, b)


def _bags(text: str | None, find: common.Memo) -> tuple[int, list[list[int]]]:
    n, bags = 0, []
    for _, _, words in sentences(text):
        n += 1
        found = [i for w in set(words) for i in find[w]]
        if found:
            bags.append(found)
    return n, bags


def score_documents(docs: DataFrame, model: SentenceModel, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a row of ``docs``: key, held_out, score, predicted, n_sentences, worst_sentence.

    A text without words (null, empty) has no sentence and scores 0; a long text is scored whole; repeated rows score
    alike; an empty table gives no rows; only key and text are read.
    """
    kind = docs.schema[key].dataType.simpleString()

    def scored(batches):
        scorer = model.scorer()
        for part, texts in common.slices(batches, "t"):
            s, n, at = zip(*map(scorer.document, texts))
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(s, pa.float64()), pa.array(n, pa.int64()), pa.array(at, pa.int64())], names=["k", "score", "n_sentences", "worst_sentence"])

    out = docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(scored, f"k {kind}, score double, n_sentences long, worst_sentence long")
    return out.select(F.col("k").alias(key), held_out(F.col("k")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "n_sentences", "worst_sentence")


def locate_sentences(docs: DataFrame, model: SentenceModel, key: str = "doc_id", text: str = "text", least: float = 0.5) -> DataFrame:
    """A row for each sentence with a score of ``least`` or more: key, sentence (its index), start, end (code points), score, text."""
    kind = docs.schema[key].dataType.simpleString()

    def located(batches):
        scorer = model.scorer()
        for part, texts in common.slices(batches, "t"):
            rows = []
            for i, t in enumerate(texts):
                for n, (a, b, z) in enumerate(scorer.sentence_logits(t)):
                    p = 1 / (1 + math.exp(-z))
                    if p >= least:
                        rows.append((i, n, a, b, p, t[a:b]))
            i, *columns = zip(*rows) if rows else [()] * 6
            yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(i, pa.int32())), *(pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.int32(), pa.int32(), pa.float64(), pa.string())))], names=["k", "sentence", "start", "end", "score", "text"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(located, f"k {kind}, sentence int, start int, end int, score double, text string").withColumnRenamed("k", key)
