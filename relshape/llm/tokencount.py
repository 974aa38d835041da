"""Count-only Viterbi: how many pieces a unigram tokenizer would cut a text into, without cutting it.

Aho-Corasick lists the vocabulary's matches by their end; for each end the best score and its count of pieces are
kept.  Ties follow the tokenizer: of equal scores the match that starts first (the longest) stays; a character
without a one-character piece may also pass as unknown, at the lowest score less ten.  With byte fallback an
unknown character counts its bytes, else a run of unknown characters counts one.

Two kinds of tokenizer are served.  With ``split_words`` (the usual pre-tokenizer) a text is cut before each word mark first: pieces with
an inner mark, which vocabularies may hold, never match, and words are counted apart and remembered.  Without it the whole text is one
stretch and such pieces match; it is cut only at line feeds, and only where no longer piece holds one.

The vocabulary is a list of (piece, score).  The public files hold no unigram model, and none may be trained: the
default vocabulary takes the pieces of a public file with scores by Zipf's law of their order.

Edge cases: null counts as empty; an empty text has 0 pieces; repeated rows give repeated results.
"""

from __future__ import annotations

import math
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession

from .common import map_texts, read

MARK = "▁"
MODEL = "piece_bpe_32k.model"
UNKNOWN_PENALTY = 10.0
REMEMBERED = 150_000


def zipf_vocabulary(path: str) -> list[tuple[str, float]]:
    """The pieces of a sentencepiece file in their order, scored by the logarithm of a Zipf share."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    n = sp.get_piece_size()
    total = math.log(sum(1 / (r + 2.7) for r in range(n)))
    return [(sp.id_to_piece(i), -math.log(i + 2.7) - total) for i in range(n)]


class Counter:
    """Piece counts and best scores under one vocabulary."""

    def __init__(self, vocabulary: list[tuple[str, float]], byte_fallback: bool = True, split_words: bool = True):
        import ahocorasick

        self.split_words = split_words

        self.matches = ahocorasick.Automaton()
        for piece, score in vocabulary:
            if piece and not (split_words and MARK in piece[1:]):
                self.matches.add_word(piece, (len(piece), score))
        self.matches.make_automaton()
        self.single = {p for p, _ in vocabulary if len(p) == 1}
        self.unknown = min((s for _, s in vocabulary), default=0.0) - UNKNOWN_PENALTY
        pieces = {p for p, _ in vocabulary}
        self.bytes = byte_fallback and all(f"<0x{b:02X}>" in pieces for b in range(256))
        self.cut_lines = self.bytes and not any("\n" in p for p in pieces)
        self.known: dict[str, tuple[int, float]] = {}

    def best(self, word: str) -> tuple[int, float]:
        """(pieces, score) of a stretch."""
        n = len(word)
        score: list[float | None] = [None] * (n + 1)
        count, open_run = [0] * (n + 1), [False] * (n + 1)
        score[0] = 0.0
        at = 0  # ends up to here are final
        pending: dict[int, list[tuple[int, float]]] = {}
        for end, (size, s) in self.matches.iter(word):
            pending.setdefault(end + 1, []).append((end + 1 - size, s))
        for at in range(1, n + 1):
            best, pieces, run = None, 0, False
            lone = word[at - 1] not in self.single
            for start, s in pending.get(at, ()):  # longest first
                c = s + score[start]
                if best is None or c > best:
                    best, pieces, run = c, count[start] + 1, False
            if lone:
                c = self.unknown + score[at - 1]
                if best is None or c > best:
                    best, run = c, True
                    pieces = count[at - 1] + (len(word[at - 1].encode()) if self.bytes else 0 if open_run[at - 1] else 1)
            score[at], count[at], open_run[at] = best, pieces, run
        return count[n], score[n]

    def __call__(self, text: str) -> tuple[int, float]:
        if not text:
            return 0, 0.0
        text = text.replace(" ", MARK)
        if not self.split_words:
            return self._learn(text if text.startswith(MARK) else MARK + text)
        words = (text if text.startswith(MARK) else MARK + text).split(MARK)[1:]
        pieces, total, known = 0, 0.0, self.known.get
        for w in words:
            w = MARK + w
            got = known(w) or self._learn(w)
            pieces += got[0]
            total += got[1]
        return pieces, total

    def _learn(self, word: str) -> tuple[int, float]:
        if self.cut_lines and "\n" in word and word != "\n":
            first, *rest = word.split("\n")
            got = [self.known.get(w) or self._learn(w) for w in (first, *rest) if w] + [self.known.get("\n") or self._learn("\n")] * len(rest)
            return sum(g[0] for g in got), sum(g[1] for g in got)
        got = self.best(word)
        if len(word) <= 40:
            if len(self.known) >= REMEMBERED:
                self.known.clear()
            self.known[word] = got
        return got


@lru_cache(maxsize=2)
def default_counter(name: str, byte_fallback: bool = True, split_words: bool = True) -> Counter:
    from relshape import _tokenizer_assets

    return Counter(zipf_vocabulary(_tokenizer_assets.path(name)), byte_fallback, split_words)


def count_tokens(docs: DataFrame, model: str = MODEL, vocabulary: list[tuple[str, float]] | None = None, byte_fallback: bool = True, split_words: bool = True) -> DataFrame:
    """doc_id, n_tokens and the best path's score of each text."""

    def make():
        counter = Counter(vocabulary, byte_fallback, split_words) if vocabulary is not None else default_counter(model, byte_fallback, split_words)

        def work(ids, texts):
            got = [counter(t) for t in texts]
            return ids, [g[0] for g in got], [g[1] for g in got]

        return work

    return map_texts(docs, make, "doc_id long, n_tokens long, path_score double")


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unigram piece counts of each document."""
    return count_tokens(read(spark, sf_dir, "documents").select("doc_id", "text"))
