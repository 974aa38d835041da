"""Language identification by hyperdimensional profiles.

Every letter has a random vector of +1 and -1, made from its code point and a seed.  An n-gram's vector binds
(multiplies) its letters' vectors, each permuted (rotated) by its place; a text's vector bundles (adds) the
vectors of its n-grams, and a language's prototype bundles its texts.  A text gets the language whose prototype
has the largest cosine with its vector.  Stretches without letters count as one separator.

Prototypes are fitted on a sample of training rows: each language gives at most about ``per_language`` texts, chosen
by the hash of their id.  Their vectors are added up by Spark; the driver holds languages x dimensions numbers.

Edge cases: a null text, or one without a letter, gets ``und`` and score 0; without training rows all texts do;
equal cosines go to the language that sorts first; one-letter texts have one n-gram, padded by separators; equal rows
get equal results.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import filter_texts, fold, map_texts, read

DIMENSIONS, NGRAM, SEED = 1024, 3, 20
#: Bound of the training sample, texts of each language.
PER_LANGUAGE = 2000
#: How fast the confidence falls with the distance between cosines.
SHARPNESS = 25.0
#: Least cosine, in deviations of a chance cosine, of a text that has a language; n-grams from which on a text is judged by it.
LEAST, JUDGED = 3.5, 100
UNKNOWN = "und"


@lru_cache(maxsize=1)
def letters() -> np.ndarray:
    """Which code points are letters."""
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)


@lru_cache(maxsize=100_000)
def letter_vector(code: int, dimensions: int, seed: int) -> np.ndarray:
    bits = np.random.Generator(np.random.Philox(key=[seed, code])).integers(0, 2, dimensions, dtype=np.int8)
    return (2 * bits - 1).astype(np.int8)


class Encoder:
    """Texts to counts of n-grams, and n-grams to vectors."""

    def __init__(self, dimensions: int = DIMENSIONS, n: int = NGRAM, seed: int = SEED):
        self.d, self.n, self.seed = dimensions, n, seed
        if n > 3:
            raise ValueError("n-grams of up to three letters fit a 64-bit code")

    def grams(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """Distinct n-grams (code points packed into 21 bits each, separators 0) and their counts."""
        c = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
        real = letters()[c]
        if not real.any():
            return np.empty(0, np.int64), np.empty(0, np.int64)
        c = np.where(real, c, 0)
        first = np.ones(len(c), bool)
        first[1:] = real[1:] | real[:-1]
        c = np.concatenate(([0], c[first], [0]))
        c = c[(c != 0) | np.concatenate(([True], c[:-1] != 0))]
        codes = c[: len(c) - self.n + 1].copy()
        for k in range(1, self.n):
            codes = codes << 21 | c[k : len(c) - self.n + 1 + k]
        return np.unique(codes, return_counts=True)

    def vectors(self, codes: np.ndarray) -> np.ndarray:
        """One row for each n-gram."""
        out = None
        for k in range(self.n):
            letter = (codes >> (21 * (self.n - 1 - k))) & 0x1FFFFF
            distinct, at = np.unique(letter, return_inverse=True)
            table = np.stack([np.roll(letter_vector(int(x), self.d, self.seed), self.n - 1 - k) for x in distinct])
            out = table[at] if out is None else out * table[at]
        return out

    def bundles(self, texts: list[str], most: int = 4_000):
        """(index, vector) of each text with a letter; n-gram vectors are shared by neighbouring texts."""
        held: list = []
        size = 0
        for i, text in enumerate(texts):
            codes, counts = self.grams(text)
            if len(codes):
                held.append((i, codes, counts))
                size += len(codes)
            if held and (size >= 8 * most or i == len(texts) - 1):
                yield from self._flush(held, most)
                held, size = [], 0
        if held:
            yield from self._flush(held, most)

    def _flush(self, held: list, most: int):
        every = np.unique(np.concatenate([h[1] for h in held]))
        sums = np.zeros((len(held), self.d), np.float32)
        for at in range(0, len(every), most):
            part = every[at : at + most]
            table = self.vectors(part).astype(np.float32)
            for row, (_, codes, counts) in enumerate(held):
                lo, hi = np.searchsorted(codes, [part[0], part[-1] + 1])
                if hi > lo:
                    sums[row] += counts[lo:hi].astype(np.float32) @ table[np.searchsorted(part, codes[lo:hi])]
        for row, (i, _, _) in enumerate(held):
            yield i, sums[row]


def fit_prototypes(docs: DataFrame, per_language: int = PER_LANGUAGE, dimensions: int = DIMENSIONS, n: int = NGRAM, seed: int = SEED) -> tuple[list[str], np.ndarray]:
    """Languages and their unit prototypes, from the columns doc_id, text and lang of ``docs``."""
    usable = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = {r["lang"]: r["count"] for r in usable.groupBy("lang").count().collect()}
    if not counts:
        return [], np.zeros((0, dimensions), np.float32)
    chance = F.create_map(*[F.lit(x) for lang, c in counts.items() for x in (lang, min(1.0, per_language / c))])
    drawn = F.pmod(F.xxhash64("doc_id", "text"), F.lit(1 << 30)) / F.lit(float(1 << 30))
    sample = usable.where(drawn < chance[F.col("lang")])

    def make():
        encoder = Encoder(dimensions, n, seed)

        def work(_, texts, langs):
            sums: dict[str, np.ndarray] = {}
            for i, v in encoder.bundles(texts):
                sums[langs[i]] = sums.get(langs[i], 0) + v / max(float(np.linalg.norm(v)), 1e-9)
            return list(sums), [[float(x) for x in v] for v in sums.values()]

        return work

    bundled = map_texts(sample, make, "lang string, v array<double>", keep=("lang",))
    cells = bundled.select("lang", F.posexplode("v").alias("d", "x")).groupBy("lang", "d").agg(F.sum("x").alias("x")).collect()
    langs = sorted({c["lang"] for c in cells})
    out = np.zeros((len(langs), dimensions))
    for c in cells:
        out[langs.index(c["lang"]), c["d"]] = c["x"]
    # A fixed number of decimals: the sum's order must not decide between languages.
    out = np.round(out, 6)
    return langs, (out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-9)).astype(np.float32)


def identify(docs: DataFrame, langs: list[str], prototypes: np.ndarray, keep: tuple[str, ...] = (), dimensions: int = DIMENSIONS, n: int = NGRAM, seed: int = SEED) -> DataFrame:
    """doc_id, the kept columns, lang_pred, score (confidence) and cosine of each text."""

    def make():
        encoder = Encoder(dimensions, n, seed)

        def work(ids, texts, *kept):
            pred, score, cosine = [UNKNOWN] * len(texts), [0.0] * len(texts), [0.0] * len(texts)
            if langs:
                for i, v in encoder.bundles(texts):
                    cos = prototypes @ (v / max(float(np.linalg.norm(v)), 1e-9))
                    best = int(np.argmax(cos))
                    pred[i], cosine[i] = langs[best], float(cos[best])
                    score[i] = float(1 / np.exp(SHARPNESS * (cos - cos[best])).sum())
            return ids, *kept, pred, score, cosine

        return work

    kinds = dict(docs.dtypes)
    schema = ", ".join(f"`{c}` {kinds[c]}" for c in ("doc_id", *keep)) + ", lang_pred string, score double, cosine double"
    return map_texts(docs, make, schema, keep=keep)


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted language of each document; prototypes come from the rows outside fold 2 of 4."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    folds = docs.withColumn("held_out", fold("doc_id", 4) == 2)
    model = fit_prototypes(folds.where(~F.col("held_out") & F.col("doc_id").isNotNull()))
    return identify(folds.select("doc_id", "text", "held_out"), *model, keep=("held_out",)).select("doc_id", "held_out", "lang_pred", "score", "cosine")


def keep_identified(docs: DataFrame, langs: list[str], prototypes: np.ndarray, least: float = LEAST, judged: int = JUDGED, dimensions: int = DIMENSIONS, n: int = NGRAM, seed: int = SEED) -> DataFrame:
    """Rows whose text has a language.

    A text without a letter has none.  A text of ``judged`` n-grams or more has one if its best cosine lies above chance: the cosine of a
    prototype and a vector that has nothing to do with it is spread around 0 with deviation 1 / sqrt(dimensions), and ``least`` such deviations
    are asked for.  Shorter texts hold too few n-grams to tell and pass, as do all with a letter where nothing was learned."""

    def make():
        encoder = Encoder(dimensions, n, seed)

        def passes(texts):
            out = [False] * len(texts)
            for i, v in encoder.bundles(texts):
                # The vector's components add up n-grams of +1 and -1; its grams are counted again for texts in question only.
                out[i] = not langs or float((prototypes @ v).max()) >= least / dimensions**0.5 * float(np.linalg.norm(v)) or int(encoder.grams(texts[i])[1].sum()) < judged
            return out

        return passes

    return filter_texts(docs, make)
