"""Quality by compression: which of two zstandard dictionaries, of good or of bad text, packs a text better.

A text is packed in stretches of ``STRETCH`` bytes (a short rest goes with the stretch before it), each alone, with the
dictionary of good texts and with that of bad ones.  The evidence is the difference of the two sizes, normalised by the length and by
the size packed without dictionary (repetitive text is long and packs small): over the whole text, and its extremes over the
stretches.  A logistic calibration turns it into a score.  Dictionaries are fitted on one half of a bounded sample, the calibration
on the other half.

Edge cases: null counts as empty; an empty text has evidence 0 and gets the calibrated score of that; with labels of one class only
(or none) all scores are that class's (or 1); equal texts get equal scores.
"""

from __future__ import annotations

import math

import numpy as np
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fold, map_texts, read
from .sampling import labelled

#: Bound of the training sample, texts of each class; bytes packed at once; dictionary size; level.
PER_CLASS, STRETCH, DICTIONARY, LEVEL = 2400, 2048, 64 << 10, 3
#: A rest shorter than this is packed with the stretch before it: sizes of a few bytes say little.
SHORTEST = 256
#: Bound of the stretches that a dictionary is trained on, times the number of sampled texts.
TRAINED = 40


def _stretches(raw: bytes) -> list[bytes]:
    """All bytes of a text, in order."""
    starts = list(range(0, len(raw), STRETCH))
    if len(starts) > 1 and len(raw) - starts[-1] < SHORTEST:
        starts.pop()
    return [raw[a:b] for a, b in zip(starts, [*starts[1:], len(raw)])]


class Packer:
    """Sizes of stretches under the two dictionaries and under none."""

    def __init__(self, good: bytes, bad: bytes):
        self.by = []
        for d in (good, bad):
            ready = zstandard.ZstdCompressionDict(d)
            ready.precompute_compress(level=LEVEL)
            self.by.append(zstandard.ZstdCompressor(dict_data=ready, write_content_size=False, write_dict_id=False).compress)
        self.by.append(zstandard.ZstdCompressor(level=LEVEL, write_content_size=False).compress)

    def evidence(self, text: str) -> list[float]:
        """The size difference of the text, over its length and over its plain packed size, each with the extremes over its stretches."""
        raw = text.encode("utf-8", "surrogatepass")
        if not raw:
            return [0.0] * 6
        sizes = np.asarray([[len(s), *(len(f(s)) for f in self.by)] for s in _stretches(raw)], float)
        out = []
        for by in (0, 3):
            each = (sizes[:, 1] - sizes[:, 2]) / sizes[:, by]
            out += [(sizes[:, 1].sum() - sizes[:, 2].sum()) / sizes[:, by].sum(), each.min(), each.max()]
        return out


def _design(x: np.ndarray, mean: np.ndarray, scale: np.ndarray) -> np.ndarray:
    z = np.clip((x - mean) / scale, -6, 6)
    k = z.shape[1]
    pairs = [z[:, i] * z[:, j] for i in range(k) for j in range(i, k)]
    return np.column_stack([np.ones(len(z)), z, *pairs])


class Quality:
    """Dictionaries and calibration."""

    def __init__(self, good: bytes, bad: bytes, mean, scale, weights):
        self.good, self.bad, self.mean, self.scale, self.weights = good, bad, mean, scale, weights

    def scores(self, packer: Packer, texts: list[str]) -> np.ndarray:
        x = np.asarray([packer.evidence(t) for t in texts])
        return 1 / (1 + np.exp(-np.clip(_design(x, self.mean, self.scale) @ self.weights, -30, 30)))


def _training_parts(texts: list[str]) -> list[bytes]:
    """Stretches of every text: all of them up to ``TRAINED`` a text on average, else up to as many of each as keep to that, spread over it."""
    cut = [_stretches(t.encode("utf-8", "surrogatepass")) for t in texts]
    left, each = TRAINED * len(cut), 0
    for i, n in enumerate(sorted(map(len, cut))):
        each = left // (len(cut) - i)
        left -= min(n, each)
    return [parts[i * len(parts) // n] for parts in cut for n in [min(len(parts), each)] for i in range(n)]


def _dictionary(texts: list[str]) -> bytes:
    parts = _training_parts(texts)
    try:
        return zstandard.train_dictionary(DICTIONARY, parts).as_bytes()
    except zstandard.ZstdError:  # too few samples to train on: their bytes serve as they are
        return b"".join(parts)[-DICTIONARY:] or b"\n"


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 30) -> np.ndarray:
    """Ridge logistic regression by Newton steps."""
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[0] = 1e-6
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (p - y) + penalty * w
        hessian = (x * (p * (1 - p))[:, None]).T @ x + np.diag(penalty)
        step = np.linalg.solve(hessian, gradient)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(rows: list[tuple[int, str, int]], base_rate: float | None = None) -> Quality | float:
    """A model from (id, text, quality); a constant where one class is missing."""
    rows = sorted(rows)
    classes = {y for _, _, y in rows}
    if len(classes) < 2:
        return float(classes.pop()) if classes else 1.0
    half = [[r for i, r in enumerate(sorted(x for x in rows if x[2] == y)) if i % 2 == k] for k in (0, 1) for y in (0, 1)]
    bad, good, more_bad, more_good = half
    rest = (more_bad + more_good) if more_bad and more_good else rows
    model = Quality(_dictionary([t for _, t, _ in good]), _dictionary([t for _, t, _ in bad]), None, None, None)
    packer = Packer(model.good, model.bad)
    x = np.asarray([packer.evidence(t) for _, t, _ in rest])
    y = np.asarray([q for _, _, q in rest], float)
    model.mean, model.scale = x.mean(0), x.std(0) + 1e-6
    model.weights = logistic(_design(x, model.mean, model.scale), y)
    if base_rate is not None:  # the sample has its own share of good texts
        share = y.mean()
        model.weights[0] += math.log(base_rate / (1 - base_rate)) - math.log(share / (1 - share))
    return model


def score_quality(docs: DataFrame, model: Quality | float, keep: tuple[str, ...] = (), threshold: float = 0.7) -> DataFrame:
    """doc_id, the kept columns, score and predicted of each text."""

    def make():
        packer = None if isinstance(model, float) else Packer(model.good, model.bad)

        def work(ids, texts, *kept):
            scores = [model] * len(texts) if packer is None else model.scores(packer, texts).tolist()
            return ids, *kept, scores, [int(s >= threshold) for s in scores]

        return work

    kinds = dict(docs.dtypes)
    schema = ", ".join(f"`{c}` {kinds[c]}" for c in ("doc_id", *keep)) + ", score double, predicted int"
    return map_texts(docs, make, schema, keep=keep)


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality score of each document; labels are learned outside fold 2 of 4."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    labels = read(spark, sf_dir, "labels").select("doc_id", "quality").where((fold("doc_id", 4) != 2) & F.col("quality").isNotNull())
    rate = labels.select(F.avg("quality")).first()[0]
    model = fit(labelled(docs, labels, "quality", PER_CLASS, salt=10), min(max(rate, 0.01), 0.99) if rate is not None else None)
    return score_quality(docs.withColumn("held_out", fold("doc_id", 4) == 2), model, keep=("held_out",)).select("doc_id", "held_out", "score", "predicted")
