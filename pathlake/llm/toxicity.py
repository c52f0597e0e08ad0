"""Toxicity by multiple-instance learning: a document is toxic if one of its sentences is.

Each sentence has a logistic score of the words in it; the document's score is their noisy-or,
1 - prod(1 - sentence score). The model is fitted to document labels only and then points at the
sentences that made a document's score. It is fitted on the driver from a bounded sample of labelled
documents (max_train, drawn by a hash of the id) and scores every whole text on the executors.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathlake.llm.common import release_memory

SENTENCE = re.compile(r"[.!?\n]+")
WORD = re.compile(r"[^\W\d_]+")
MAX_TRAIN = 8_000
MAX_FEATURES = 2_048
MAX_CACHE = 200_000  # words a worker remembers
STEMS = (3, 4, 5)
THRESHOLD = 0.3


def features(word: str) -> list[str]:
    """The word itself and its beginnings, so that inflected forms share what is learnt of their stem."""
    return [word, *(word[:n] + "*" for n in STEMS if len(word) > n)]


@dataclass
class Model:
    """weights: feature -> weight. A sentence scores sigmoid(bias + the weights of its distinct words)."""

    weights: dict[str, float]
    bias: float

    def __post_init__(self):
        self.known: dict[str, float] = {}

    def weight(self, word: str) -> float:
        found = self.known.get(word)
        if found is None:
            if len(self.known) > MAX_CACHE:
                self.known.clear()
            found = self.known[word] = sum(self.weights.get(f, 0.0) for f in features(word))
        return found

    def sentence_scores(self, text: str) -> list[tuple[str, float]]:
        """Each sentence that holds a word, with its score."""
        out = []
        for s in SENTENCE.split(text):
            words = sorted(set(WORD.findall(s.lower())))
            if words:
                z = self.bias + sum(map(self.weight, words))
                out.append((s.strip(), float(1 / (1 + np.exp(-z)))))
        return out

    def score(self, text: str) -> float:
        """Noisy-or of the sentences; 0 for a text without words."""
        z = [sum(map(self.weight, sorted(set(words)))) for s in SENTENCE.split(text.lower()) if (words := WORD.findall(s))]
        return float(-np.expm1(-np.logaddexp(0.0, self.bias + np.array(z)).sum())) if z else 0.0

    def offending(self, text: str, threshold: float = THRESHOLD) -> list[str]:
        """The sentences that reach the threshold alone, or else the highest one."""
        found = self.sentence_scores(text)
        high = [s for s, p in found if p >= threshold]
        return high or [s for s, _ in sorted(found, key=lambda x: -x[1])[:1]]


def held_out(id_col: str = "doc_id") -> F.Column:
    """The documents whose labels are never learnt from: crc32 of the id as text leaves 2 by 4."""
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(4)).eqNullSafe(F.lit(2))


def _features(texts: list[str]) -> list[list[list[str]]]:
    """The distinct words of each sentence of each text; equal words are one string in memory."""
    pool: dict[str, str] = {}
    return [[sorted({pool.setdefault(x, x) for x in w}) for s in SENTENCE.split(t.lower()) if (w := WORD.findall(s))] for t in texts]


def fit(texts: list[str], labels: list[int], max_features: int = MAX_FEATURES, rounds: int = 150, l2: float = 1e-4) -> Model:
    """Maximum likelihood of the noisy-or by full-batch Adam, over the words that tell the labels apart best.

    Without texts of both labels there is nothing to tell apart: the model then knows no word and
    gives every sentence a score near 0.
    """
    y = np.asarray(labels, np.float64)
    n, n_pos = len(y), float(y.sum())
    if not 0 < n_pos < n:
        return Model({}, -12.0)
    docs = _features(texts)
    seen, hits = Counter(), Counter()
    for own, label in zip(docs, labels, strict=True):
        words = {f for s in own for w in s for f in features(w)}
        seen.update(words)
        if label:
            hits.update(words)
    rate = n_pos / n
    signal = {w: (hits[w] - c * rate) / np.sqrt(c * rate * (1 - rate)) for w, c in seen.items() if c >= 3}
    best = sorted(signal, key=lambda w: (-abs(signal[w]), w))[:max_features]
    number = {w: k for k, w in enumerate(best)}

    flat, sentence, document, plain = [], [], [], np.zeros(n)
    for d, own in enumerate(docs):
        for words in own:
            known = [number[f] for w in words for f in features(w) if f in number]
            if known:
                flat += known
                sentence += [len(document)] * len(known)
                document.append(d)
            else:
                plain[d] += 1
    flat, sentence, document = np.array(flat, np.int64), np.array(sentence, np.int64), np.array(document, np.int64)
    weights, bias, size = np.zeros(len(best)), -5.0, len(document)
    first, second = np.zeros(len(best) + 1), np.zeros(len(best) + 1)
    for step in range(1, rounds + 1):
        z = bias + np.bincount(sentence, weights[flat], size)
        p, base = 1 / (1 + np.exp(-z)), 1 / (1 + np.exp(-bias))
        clean = -np.bincount(document, np.logaddexp(0.0, z), n) - plain * np.logaddexp(0.0, bias)  # log of the product
        total = np.clip(-np.expm1(clean), 1e-9, 1.0)
        pull = np.where(y == 1, np.exp(clean) / total, -1.0)  # d log-likelihood / d(-log clean)
        by_sentence = pull[document] * p
        gradient = np.empty(len(best) + 1)
        gradient[:-1] = np.bincount(flat, by_sentence[sentence], len(best)) / n - l2 * weights
        gradient[-1] = (by_sentence.sum() + (pull * plain).sum() * base) / n
        first, second = 0.9 * first + 0.1 * gradient, 0.999 * second + 0.001 * gradient**2
        move = 0.1 * first / (1 - 0.9**step) / (np.sqrt(second / (1 - 0.999**step)) + 1e-9)
        weights, bias = weights + move[:-1], bias + move[-1]
    return Model({w: float(x) for w, x in zip(best, weights, strict=True) if x}, float(bias))


def train(docs: DataFrame, labels: DataFrame, max_train: int = MAX_TRAIN) -> Model:
    """Fits a model to labels.toxic of the documents that aren't held out.

    At most max_train labelled documents are used, those with the smallest hash of the id; null
    labels, null ids and labels without a document teach nothing.
    """
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & ~held_out()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    order = [F.xxhash64("doc_id"), F.col("doc_id")]
    chosen = known.orderBy(*order).limit(max_train)  # max_train ids and labels: a bounded broadcast
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    rows = texts.join(F.broadcast(chosen), "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"), F.max("toxic").alias("toxic"))
    found = sorted(rows.toLocalIterator(), key=lambda r: r["doc_id"])
    model = fit([r["text"] for r in found], [int(r["toxic"]) for r in found])
    del found
    release_memory()
    return model


def score_of(text: F.Column, model: Model) -> F.Column:
    """A document's score; 0 for null and empty texts. The model's size is bounded by MAX_FEATURES."""

    @F.pandas_udf("double")
    def scores(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            yield pd.Series([model.score(t) if t else 0.0 for t in texts], dtype="float64")
        release_memory()

    return scores(text)


def located(text: F.Column, model: Model, threshold: float = THRESHOLD) -> F.Column:
    """A struct of a document's score and its offending sentences, which are looked for if the score reaches the threshold."""

    @F.pandas_udf("struct<score double, offending array<string>>")
    def found(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for texts in batches:
            own = [model.score(t) if t else 0.0 for t in texts]
            yield pd.DataFrame({"score": own, "offending": [model.offending(t, threshold) if p >= threshold else [] for t, p in zip(texts, own, strict=True)]})
        release_memory()

    return found(text)


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """All input columns, score, predicted and offending: the sentences that made a predicted document's score, empty for others.

    These are the sentences that reach the threshold alone, or else the highest. Input columns of these
    names are replaced. Null and empty texts score 0; an empty table gives an empty result.
    """
    docs = docs.drop("score", "predicted", "offending")
    out = docs.withColumn("__found", located(F.col("text"), model, threshold))
    out = out.select(*docs.columns, "__found.score", "__found.offending")
    return out.select(*docs.columns, "score", F.when(F.col("score") >= threshold, 1).otherwise(0).alias("predicted"), "offending")
