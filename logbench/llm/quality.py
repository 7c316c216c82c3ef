"""Document quality from a linear-chain conditional random field over lines.

Every line is good or bad. Its evidence is a set of binned features of the line itself and of the lines before and after
it; neighbouring labels depend on each other through a transition matrix. The field is fitted by gradient ascent on the
conditional likelihood of at most SAMPLE labelled documents and labelled.BUDGET characters of each class, whose lines bear
their document's label, in one task of an executor. For scoring, forward-backward gives each line's probability of being good; a document's quality is the mean weighted by the
lines' lengths. Lines without any character count one.

A null or empty text is one empty line. Repeated rows get equal scores; ids and columns of any other name never matter; a
null id is not held out. Texts of any length are scored whole. An empty table gives no rows; without labels every score
is 0.5.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from logbench.llm import labelled
from logbench.llm.common import map_rows, text_column, text_or_empty

SAMPLE = 1500
THRESHOLD = 0.3
ROUNDS = 150
RIDGE = 1e-3
#: Upper edges of the bins of each feature, in the order that features() gives them.
EDGES: tuple[tuple[str, tuple[float, ...]], ...] = (
    ("characters", (0.5, 12, 30, 60, 120, 300, 1000)),
    ("words", (0.5, 1.5, 4, 10, 25, 80)),
    ("mean word length", (2.5, 3.5, 4.5, 5.5, 6.5, 8, 11)),
    ("share of letters", (0.4, 0.55, 0.65, 0.72, 0.76, 0.8, 0.84)),
    ("share of capitals among letters", (0.01, 0.03, 0.06, 0.12, 0.3, 0.7)),
    ("share of digits", (0.001, 0.02, 0.1, 0.3)),
    ("share of other signs", (0.005, 0.015, 0.03, 0.06, 0.12, 0.25)),
    ("share of distinct words", (0.1, 0.3, 0.5, 0.7, 0.85, 0.95)),
    ("share of words equal to the one before", (0.001, 0.02, 0.1, 0.3)),
    ("ends a sentence", (0.5,)),
    ("begins with a capital", (0.5,)),
    ("bars and bullets a word", (0.001, 0.05, 0.3)),
    ("repeats a line before", (0.5,)),
)
COUNT = len(EDGES)
BINS = 1 + max(len(e) for _, e in EDGES)
_LETTERS = re.compile(r"[^\W\d_]+")
_BARS = re.compile(r"[|•·»>*#]")


def features(line: str, again: bool) -> bytes:
    """Bin of each feature of a line, one byte each."""
    n = len(line)
    words = line.split()
    k = len(words)
    joined = "".join(_LETTERS.findall(line))
    n_letters = len(joined)
    capitals = sum(map(str.isupper, joined)) if not joined.islower() else 0
    digits = sum(map(line.count, "0123456789")) if n_letters < n else 0
    spaces = max(0, k - 1)
    other = max(0, n - n_letters - digits - spaces)
    lower = [w.lower() for w in words]
    same = sum(a == b for a, b in zip(lower, lower[1:], strict=False))
    stripped = line.rstrip()
    values = (
        n, k, (n - spaces) / k if k else 0, n_letters / n if n else 0, capitals / n_letters if n_letters else 0, digits / n if n else 0, other / n if n else 0,
        len(set(lower)) / k if k else 1, same / (k - 1) if k > 1 else 0, stripped[-1:] in (".", "!", "?", ":"), stripped[:1].isupper(), len(_BARS.findall(line)) / k if k else 0, again,
    )
    return bytes(_bin(v, e) for v, (_, e) in zip(values, EDGES, strict=True))


def _bin(value: float, edges: tuple[float, ...]) -> int:
    k = 0
    for e in edges:
        if value < e:
            break
        k += 1
    return k


def observe(text: str) -> tuple[bytes, list[int]]:
    """Feature bins of all lines, COUNT bytes each, and the lines' weights."""
    lines = text.split("\n")
    seen: set[int] = set()
    out, weights = [], []
    for line in lines:
        h = hash(line)
        out.append(features(line, h in seen))
        if line:
            seen.add(h)
        weights.append(max(1, len(line)))
    return b"".join(out), weights


def _columns(bins: np.ndarray) -> np.ndarray:
    """Lines x COUNT bins to indices into one weight vector."""
    return bins.astype(np.int64) + np.arange(COUNT) * BINS


class Field:
    """Weights of a line's own features, of those of the line before and after, bias and transitions (from, to)."""

    def __init__(self):
        self.own, self.before, self.after = (np.zeros(COUNT * BINS) for _ in range(3))
        self.bias, self.moves = np.zeros(1), np.zeros((2, 2))

    def evidence(self, bins: np.ndarray) -> np.ndarray:
        """Log-odds that each line is good, before neighbouring labels count."""
        at = _columns(bins)
        e = self.own[at].sum(1) + self.bias[0]
        e[1:] += self.before[at[:-1]].sum(1)
        e[:-1] += self.after[at[1:]].sum(1)
        return e

    def marginals(self, bins: np.ndarray) -> list[float]:
        """Probability of good for each line, by forward and backward log-odds."""
        e = self.evidence(bins).tolist()
        (m00, m01), (m10, m11) = self.moves.tolist()
        exp, log = math.exp, math.log
        f, a = [], None
        for x in e:
            # log-odds of what arrives at good and at bad
            a = x if a is None else x + _arrive(a, m00, m01, m10, m11, exp, log)
            f.append(a)
        b, out = 0.0, [0.0] * len(e)
        for t in range(len(e) - 1, -1, -1):
            out[t] = 1 / (1 + exp(-max(-60.0, min(60.0, f[t] + b))))
            b = _arrive(e[t] + b, m00, m10, m01, m11, exp, log)
        return out

    def score(self, text: str) -> float:
        raw, weights = observe(text)
        bins = np.frombuffer(raw, np.uint8).reshape(-1, COUNT)
        p = self.marginals(bins)
        return sum(map(float.__mul__, p, map(float, weights))) / sum(weights)


def _arrive(a: float, m00: float, m01: float, m10: float, m11: float, exp, log) -> float:
    """Log-odds of the next label from log-odds a of this one, by moves m[from][to]."""
    if a > 0:
        z = exp(-min(a, 60.0))
        return log((exp(m11) + z * exp(m01)) / (exp(m10) + z * exp(m00)))
    z = exp(max(a, -60.0))
    return log((z * exp(m11) + exp(m01)) / (z * exp(m10) + exp(m00)))


def fit(docs: list[np.ndarray], labels: list[int], rounds: int = ROUNDS) -> Field:
    """Gradient ascent (AdaGrad) on the mean log-likelihood of the label sequences; documents of a class weigh alike
    however many lines they have. docs: lines x COUNT bins of each document, longest first or not."""
    field = Field()
    if not docs:
        return field
    order = sorted(range(len(docs)), key=lambda k: -len(docs[k]))
    docs, y = [docs[k] for k in order], np.array([labels[k] for k in order])
    sizes = np.array([len(d) for d in docs])
    steps, n = int(sizes[0]), len(docs)
    # Line t of every document that has one: a prefix of the documents, as they are sorted by length.
    have = [int((sizes > t).sum()) for t in range(steps)]
    starts = np.concatenate([[0], np.cumsum(have)])
    place = np.concatenate([starts[:-1][np.arange(s)] + k for k, s in enumerate(sizes)]) if n else np.zeros(0, np.int64)
    at = np.empty((int(sizes.sum()), COUNT), np.int64)
    at[place] = _columns(np.concatenate(docs))
    doc = np.concatenate([np.arange(h) for h in have])
    time = np.repeat(np.arange(steps), have)
    prev = np.where(time > 0, starts[np.maximum(time - 1, 0)] + doc, -1)
    has_next = np.zeros(len(doc), bool)
    has_next[prev[prev >= 0]] = True
    nxt = np.full(len(doc), -1)
    nxt[prev[prev >= 0]] = np.flatnonzero(prev >= 0)
    truth = y[doc].astype(float)
    weight = (1 / sizes)[doc] / n
    sums = {k: 1e-8 for k in ("own", "before", "after", "bias", "moves")}
    for _ in range(rounds):
        e = field.own[at].sum(1) + field.bias[0]
        left, right = field.before[at].sum(1), field.after[at].sum(1)
        e += np.where(prev >= 0, left[prev], 0) + np.where(nxt >= 0, right[nxt], 0)
        m = field.moves
        f, b = np.empty_like(e), np.zeros_like(e)
        for t in range(steps):
            s = slice(starts[t], starts[t + 1])
            f[s] = e[s]
            if t:
                p = f[starts[t - 1] : starts[t - 1] + have[t]]
                f[s] += np.logaddexp(p + m[1, 1], m[0, 1]) - np.logaddexp(p + m[1, 0], m[0, 0])
        for t in range(steps - 2, -1, -1):
            q = slice(starts[t + 1], starts[t + 2])
            g = e[q] + b[q]
            b[starts[t] : starts[t] + have[t + 1]] = np.logaddexp(g + m[1, 1], m[1, 0]) - np.logaddexp(g + m[0, 1], m[0, 0])
        good = 1 / (1 + np.exp(-np.clip(f + b, -60, 60)))
        err = (truth - good) * weight
        grads = {
            "own": np.bincount(at.ravel(), np.repeat(err, COUNT), COUNT * BINS),
            "before": np.bincount(at[prev[prev >= 0]].ravel(), np.repeat(err[prev >= 0], COUNT), COUNT * BINS),
            "after": np.bincount(at[nxt[nxt >= 0]].ravel(), np.repeat(err[nxt >= 0], COUNT), COUNT * BINS),
            "bias": np.array([err.sum()]),
        }
        later = np.flatnonzero(prev >= 0)
        moves = np.zeros((2, 2))
        if len(later):
            a, g, w = f[prev[later]], e[later] + b[later], weight[later]
            joint = np.stack([np.zeros_like(a) + m[0, 0], g + m[0, 1], a + m[1, 0], a + g + m[1, 1]])
            joint = np.exp(joint - joint.max(0))
            joint = joint / joint.sum(0)
            hit = truth[later]
            moves[1, 1], moves[0, 0] = (w * hit).sum(), (w * (1 - hit)).sum()
            moves -= (joint * w).sum(1).reshape(2, 2)
        grads["moves"] = moves
        for name, g in grads.items():
            now = getattr(field, name)
            g = g - RIDGE * now / 10
            sums[name] = sums[name] + g * g
            setattr(field, name, now + 0.2 * g / np.sqrt(sums[name]))
    return field


def train(docs: DataFrame, labels: DataFrame, column: str = "quality", per_class: int = SAMPLE, text: str = "text", key: str = "doc_id", budget: int = labelled.BUDGET) -> Field:
    """Fit on a labelled sample of at most per_class ids and budget characters of each class.

    Executors make the bins and one task fits the field; the driver holds its weights.
    """

    def make():
        return lambda rows: ((k, y, len(words), observe(words)[0]) for k, y, words in rows)

    def model(rows: pa.Table) -> tuple[bytes]:
        field = fit([np.frombuffer(b, np.uint8).reshape(-1, COUNT) for b in rows.column("bins").to_pylist()], rows.column("label").to_pylist())
        return (np.concatenate([field.own, field.before, field.after, field.bias, field.moves.ravel()]).astype("<f8").tobytes(),)

    bins = map_rows(labelled.sample(docs, labels, column, per_class, text=text, key=key), make, "k long, label int, chars int, bins binary")
    weights = np.frombuffer(labelled.fitted(labelled.within_budget(bins, budget), ["k", "chars"], model, "weights binary")[0], "<f8")
    field, n = Field(), COUNT * BINS
    field.own, field.before, field.after = (weights[k * n : (k + 1) * n] for k in range(3))
    field.bias, field.moves = weights[3 * n : 3 * n + 1], weights[3 * n + 1 :].reshape(2, 2)
    return field


def score(docs: DataFrame, field: Field, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key and score of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(field)
    return docs.select(F.col(key).cast("long").alias(key), text_column(docs.sparkSession, lambda: shared.value.score, "double", text).alias("score"))


def line_marginals(docs: DataFrame, field: Field, text: str = "text", key: str = "doc_id") -> DataFrame:
    """One row per line: key, line (from 0), length, good (probability)."""
    shared = docs.sparkSession.sparkContext.broadcast(field)

    def make():
        own = shared.value

        def work(rows) -> Iterator[tuple]:
            for k, words in rows:
                raw, _ = observe(words)
                p = own.marginals(np.frombuffer(raw, np.uint8).reshape(-1, COUNT))
                yield from ((k, t, len(line), p[t]) for t, line in enumerate(words.split("\n")))

        return work

    return map_rows(docs.select(F.col(key).cast("long"), text_or_empty(text)), make, f"{key} long, line int, length int, good double")


def classify(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key, held_out, score, predicted."""
    scored = score(docs, train(docs, labels, text=text, key=key), text, key)
    return scored.select(key, labelled.held_out(key).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
