"""Toxicity: subword-bag embeddings averaged into a linear softmax, trained jointly in numpy.

A word is the sum of the vectors of its own bucket and of the buckets of its character n-grams, so that misspellings not
seen in training share most of their vectors with words that were. A document is the average over its words' buckets.
Embeddings and softmax weights are fitted together by AdaGrad, one document at a time, on at most SAMPLE labelled
documents and labelled.BUDGET characters of each class, in one task of an executor. For scoring, an embedding's product with the softmax weights is one number a bucket, so executors
get a table of fixed size. Averages count STEADY buckets of zero vectors, which keeps texts of a few words near the bias.

A null, empty or wordless text gets the score of the bias. Repeated rows get equal scores; ids and columns of any other
name never matter; a null id is not held out. Texts of any length are scored whole. An empty table gives no rows; without
labels every score is 0.5.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from logbench.llm import labelled
from logbench.llm.common import kept, map_rows, text_column

BUCKETS = 1 << 17
DIM = 8
NGRAMS = (3, 4, 5)
#: Labelled documents of each class that the model is fitted on at most.
SAMPLE = 1000
#: Buckets met in fewer documents of the sample have no vector.
LEAST_DOCS = 3
#: Passes over the sample: as many as make about UPDATES steps, within these bounds.
UPDATES, EPOCHS = 24_000, (12, 80)
RATE = 0.3
#: Buckets of zero vectors added to each average: a few words prove little.
STEADY = 400
WORDS = re.compile(r"[^\W\d_]+")
CACHE_WORDS = 200_000


def buckets(word: str) -> list[int]:
    """Bucket of the word and of the n-grams of the word between marks of its ends."""
    crc, mask = zlib.crc32, BUCKETS - 1
    marked = f"<{word}>"
    out = [crc(marked.encode()) & mask]
    for n in NGRAMS:
        if len(marked) > n:
            out += [crc(marked[k : k + n].encode()) & mask for k in range(len(marked) - n + 1)]
    return out


def bag(text: str) -> tuple[list[int], list[float]]:
    """Distinct buckets of a text and their weights: a word that occurs n times counts 1 + log(n) times."""
    counts: dict[int, float] = {}
    for word, n in Counter(WORDS.findall(text.lower())).items():
        weight = 1 + math.log(n)
        for b in buckets(word):
            counts[b] = counts.get(b, 0.0) + weight
    return list(counts), list(counts.values())


def fit(bags: list[tuple[np.ndarray, np.ndarray]], labels: list[int], seed: int = 3) -> tuple[np.ndarray, float]:
    """Number of each bucket and bias: log-odds of a document are the bias plus the mean of its buckets' numbers."""
    rng = np.random.default_rng(seed)
    seen = np.zeros(BUCKETS, np.int64)
    for ids, _ in bags:
        seen[ids] += 1
    known = seen >= LEAST_DOCS
    vectors = rng.uniform(-1 / DIM, 1 / DIM, (BUCKETS, DIM))
    vectors[~known] = 0
    softmax, bias = rng.uniform(-0.5, 0.5, (DIM, 2)), np.zeros(2)
    sum_v, sum_s, sum_b = np.full(BUCKETS, 1e-12), np.full((DIM, 2), 1e-8), np.full(2, 1e-8)
    docs = []
    for (ids, n), y in zip(bags, labels, strict=True):
        total = n.sum()
        at = known[ids]
        docs.append((ids[at], n[at] / (total + STEADY), y))
    share = np.bincount(labels, minlength=2) / max(1, len(labels))
    for _ in range(min(EPOCHS[1], max(EPOCHS[0], UPDATES // max(1, len(docs))))):
        for k in rng.permutation(len(docs)):
            ids, weight, y = docs[k]
            hidden = weight @ vectors[ids]
            z = hidden @ softmax + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y] -= 1
            p *= 0.5 / max(share[y], 1e-9)
            back = softmax @ p
            sum_v[ids] += weight * weight * (back @ back)
            vectors[ids] -= (RATE * weight / np.sqrt(sum_v[ids]))[:, None] * back
            grad = np.outer(hidden, p)
            sum_s += grad * grad
            softmax -= RATE * 0.3 * grad / np.sqrt(sum_s)
            sum_b += p * p
            bias -= RATE * 0.1 * p / np.sqrt(sum_b)
    return vectors @ (softmax[:, 1] - softmax[:, 0]), float(bias[1] - bias[0])


class _Scorer:
    """Words to (sum, number) of their buckets' values, kept for one worker process and model."""

    def __init__(self, values: np.ndarray, bias: float):
        self.values, self.bias, self.words = values.tolist(), bias, {}

    def word(self, word: str) -> tuple[float, int]:
        known = self.words.get(word)
        if known is None:
            ids = buckets(word)
            values = self.values
            known = (sum([values[b] for b in ids]), len(ids))
            if len(self.words) >= CACHE_WORDS:
                self.words.clear()
            self.words[word] = known
        return known

    def score(self, text: str) -> float:
        words = WORDS.findall(text.lower())
        if not words:
            return _sigmoid(self.bias)
        total, size, look, get, log = 0.0, 0.0, self.word, self.words.get, math.log
        for word, n in Counter(words).items():
            value, parts = get(word) or look(word)
            weight = 1 + log(n) if n > 1 else 1
            total += weight * value
            size += weight * parts
        return _sigmoid(self.bias + total / (size + STEADY))


def _sigmoid(x: float) -> float:
    return 1 / (1 + math.exp(-max(-60.0, min(60.0, x))))


def train(docs: DataFrame, labels: DataFrame, column: str = "toxic", per_class: int = SAMPLE, text: str = "text", key: str = "doc_id", budget: int = labelled.BUDGET) -> tuple[np.ndarray, float]:
    """Fit on a labelled sample of at most per_class ids and budget characters of each class.

    Executors make the bags and one task fits them; the driver holds a number for each bucket.
    """

    def make():
        return lambda rows: ((k, y, len(words), *bag(words)) for k, y, words in rows)

    def model(rows: pa.Table) -> tuple[bytes, float]:
        ids, n = (rows.column(c).combine_chunks() for c in ("ids", "n"))
        values, bias = fit([(np.asarray(ids[k].values), np.asarray(n[k].values, np.float64)) for k in range(len(rows))], rows.column("label").to_pylist())
        return values.astype("<f4").tobytes(), bias

    bags = map_rows(labelled.sample(docs, labels, column, per_class, text=text, key=key), make, "k long, label int, chars int, ids array<int>, n array<float>")
    values, bias = labelled.fitted(labelled.within_budget(bags, budget), ["k", "chars"], model, "bucket_values binary, bias double")
    return np.frombuffer(values, "<f4"), bias


def score_column(docs: DataFrame, model: tuple[np.ndarray, float], text: str = "text") -> Column:
    values, bias = model
    shared = docs.sparkSession.sparkContext.broadcast((f"{zlib.crc32(values.tobytes()):x}-{bias!r}", values, bias))

    def make():
        name, numbers, base = shared.value
        return kept(f"toxicity {name}", lambda: _Scorer(numbers, base)).score

    return text_column(docs.sparkSession, make, "double", text)


def score(docs: DataFrame, model: tuple[np.ndarray, float], text: str = "text", key: str = "doc_id") -> DataFrame:
    """key and score of every row."""
    return docs.select(F.col(key).cast("long").alias(key), score_column(docs, model, text).alias("score"))


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key, held_out, score, predicted."""
    scored = score(docs, train(docs, labels, text=text, key=key), text, key)
    return scored.select(key, labelled.held_out(key).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def reject(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, text: str = "text", key: str = "doc_id") -> DataFrame:
    """docs without those scored at or over threshold by a model fitted on labels that are not held out."""
    return docs.filter(score_column(docs, train(docs, labels, text=text, key=key), text) < threshold)
