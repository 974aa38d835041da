"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic texts are the positives; all other text is unlabelled, a share of it (the class prior) toxic
too.  A logistic classifier in numpy minimises the prior-corrected risk: the positives' loss weighed by the prior, plus
the unlabelled texts' loss as negatives less the share of it that hidden positives explain.  That difference cannot be
negative in truth; where a step's estimate falls below zero, the step goes the other way for it.

Features are the presence of words (letters and digits, lower case) and of beginnings of words (four and five letters of
longer ones: stems take endings); those are chosen whose share among positives differs most, in units of its chance variation, from their share among the unlabelled.  The sample for fitting is bounded by
``POSITIVES`` and ``UNLABELLED``; the prior is the share of toxic rows among labelled training rows, and a Platt step on the
same labelled training rows sets the scale of the scores.

Edge cases: null counts as empty; an empty text scores as one without any chosen word; without positives all scores are the
prior (0 without labels); equal texts get equal scores.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fold, map_texts, read
from .sampling import labelled, unlabelled

#: Bounds of the training sample, and of the words a model keeps.
POSITIVES, UNLABELLED, FEATURES = 3000, 9000, 4000
#: Least standardised difference of a chosen word.
LEAST_Z = 2.0
WORDS = re.compile(r"[^\W_]+").findall  # neither a word nor a beginning holds a colon


def words(text: str) -> set[str]:
    return set(WORDS(text.lower()))


def features(text: str) -> set[str]:
    """Words, and beginnings of words marked by their length."""
    w = words(text)
    return w | {f"4:{x[:4]}" for x in w if len(x) > 4} | {f"5:{x[:5]}" for x in w if len(x) > 5}


class Model:
    """Weights of words, and the scale of the scores."""

    def __init__(self, weights: dict[str, float], bias: float, slope: float = 1.0, shift: float = 0.0):
        self.weights, self.bias, self.slope, self.shift = weights, bias, slope, shift
        self.whole = {x: v for x, v in weights.items() if x[1:2] != ":"}
        self.four = {x[2:]: v for x, v in weights.items() if x.startswith("4:")}
        self.five = {x[2:]: v for x, v in weights.items() if x.startswith("5:")}

    def raw(self, text: str) -> float:
        w = words(text)
        found = [self.whole[x] for x in w & self.whole.keys()]
        found += [self.four[x] for x in {x[:4] for x in w if len(x) > 4} & self.four.keys()]
        found += [self.five[x] for x in {x[:5] for x in w if len(x) > 5} & self.five.keys()]
        # In order of size: the sum must not depend on a set's order.
        return self.bias + sum(sorted(found))

    def score(self, text: str) -> float:
        return 1 / (1 + np.exp(-min(max(self.slope * self.raw(text) + self.shift, -30.0), 30.0)))


def choose_words(positive: list[str], unlabelled: list[str], most: int) -> list[str]:
    """Features with the largest standardised difference of document shares.  Texts are gone through one by one; only counts are held."""
    seen = Counter()
    for t in positive:
        seen.update(features(t))
    a = {w: k for w, k in seen.items() if k >= 3}
    del seen
    b = Counter()
    for t in unlabelled:
        b.update(features(t) & a.keys())
    n, m = max(len(positive), 1), max(len(unlabelled), 1)
    found = []
    for w, k in a.items():
        p, q = k / n, b[w] / m
        found.append((-(p - q) / np.sqrt((p + q + 1 / m) * (1 / n + 1 / m) / 2), w))
    return [w for z, w in sorted(found)[:most] if z <= -LEAST_Z]


def nnpu(positive: list[np.ndarray], unlabelled: list[np.ndarray], size: int, prior: float, rounds: int = 300, rate: float = 0.05, ridge: float = 2e-4) -> tuple[np.ndarray, float]:
    """Weights and bias that minimise the non-negative risk; each text is an array of its features' numbers."""

    def packed(rows):
        return np.concatenate([np.empty(0, np.int64), *rows]).astype(np.int64), np.repeat(np.arange(len(rows)), [len(r) for r in rows])

    (pc, pr), (uc, ur) = packed(positive), packed(unlabelled)
    n, m = len(positive), len(unlabelled)
    w, bias = np.zeros(size + 1), float(np.log(prior / (1 - prior)))
    w[-1] = bias
    first, second = np.zeros(size + 1), np.zeros(size + 1)
    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    soft = lambda z: np.logaddexp(0, z)

    def gradient(cols, rows, d):
        return np.append(np.bincount(cols, d[rows], size), d.sum())

    for t in range(1, rounds + 1):
        zp = np.bincount(pr, w[pc], n) + w[-1]
        zu = np.bincount(ur, w[uc], m) + w[-1]
        negative_part = soft(zu).mean() - prior * soft(zp).mean()
        # Gradient of the prior-weighed loss of positives as positives, and of the corrected loss of negatives.
        as_positive = gradient(pc, pr, -prior * sigmoid(-zp) / n)
        as_negative = gradient(uc, ur, sigmoid(zu) / m) - gradient(pc, pr, prior * sigmoid(zp) / n)
        g = as_positive + as_negative if negative_part >= 0 else -as_negative
        g[:-1] += ridge * w[:-1]
        first = 0.9 * first + 0.1 * g
        second = 0.999 * second + 0.001 * g * g
        w -= rate * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.999**t)) + 1e-8)
    return w[:-1], float(w[-1])


def platt(z: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and shift of the logistic curve through labelled raw scores."""
    from .quality import logistic

    x = np.column_stack([np.ones(len(z)), z])
    shift, slope = logistic(x, y, ridge=1e-3)
    return float(slope), float(shift)


def fit(positive: list[str], unlabelled: list[str], prior: float, labelled: list[tuple[str, int]] = (), most: int = FEATURES) -> Model:
    """A model from texts; ``labelled`` (text, 0 or 1) sets the scale only."""
    if not positive or not unlabelled:
        return Model({}, 0.0, 0.0, float(np.log(prior / (1 - prior))) if 0 < prior < 1 else -30.0)
    chosen = choose_words(positive, unlabelled, most)
    at = {w: i for i, w in enumerate(chosen)}
    rows = lambda texts: [np.fromiter(sorted(at[w] for w in features(t) & at.keys()), np.int64) for t in texts]
    weights, bias = nnpu(rows(positive), rows(unlabelled), len(chosen), min(max(prior, 1e-3), 0.99))
    model = Model({w: round(float(x), 6) for w, x in zip(chosen, weights, strict=True) if abs(x) > 1e-4}, round(bias, 6))
    if len({y for _, y in labelled}) == 2:
        z = np.array([model.raw(t) for t, _ in labelled])
        model.slope, model.shift = platt(z, np.array([y for _, y in labelled], float))
    return model


def score_toxicity(docs: DataFrame, model: Model, keep: tuple[str, ...] = (), threshold: float = 0.5) -> DataFrame:
    """doc_id, the kept columns, score and predicted of each text."""

    def make():
        def work(ids, texts, *kept):
            scores = [float(model.score(t)) for t in texts]
            return ids, *kept, scores, [int(s >= threshold) for s in scores]

        return work

    kinds = dict(docs.dtypes)
    schema = ", ".join(f"`{c}` {kinds[c]}" for c in ("doc_id", *keep)) + ", score double, predicted int"
    return map_texts(docs, make, schema, keep=keep)


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity score of each document; labels are learned outside fold 0 of 5."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    labels = read(spark, sf_dir, "labels").select("doc_id", "toxic").where((fold("doc_id", 5) > 0) & F.col("toxic").isNotNull())
    stats = labels.select(F.avg("toxic").alias("rate")).first()
    prior = stats["rate"] or 0.0
    sample = labelled(docs, labels, "toxic", POSITIVES, salt=6)
    # The unlabelled are drawn from all text, whatever its labels: toxic texts are among them at their own rate.
    pool = unlabelled(docs, UNLABELLED, docs.count(), salt=66)
    model = fit([t for _, t, y in sample if y == 1], pool, prior, [(t, y) for _, t, y in sample])
    if prior and 0 < prior < 1 and model.weights and len({y for _, _, y in sample}) == 2:
        share = sum(y for _, _, y in sample) / len(sample)
        model.shift += float(np.log(prior / (1 - prior)) - np.log(share / (1 - share)))
    return score_toxicity(docs.withColumn("held_out", fold("doc_id", 5) == 0), model, keep=("held_out",)).select("doc_id", "held_out", "score", "predicted")
