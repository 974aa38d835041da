"""Byte-pair encoding as a streaming transducer with bounded lookahead, and the way back by a state machine.

A merge list fixes, for every prefix of a symbol sequence, one last token: the token that ends there and
that may follow the last token of the prefix before it (two tokens may stand side by side when merging their
joined symbols gives just these two).  An Aho-Corasick automaton over the spellings of the tokens, its
states made when first reached, names those that end at a symbol, longest first.  No token is longer than ``lookahead`` symbols, so every later token starts at
one of the last ``lookahead`` prefixes; as soon as these all descend from one boundary, the tokens before it can no
longer change and leave the transducer.  What is kept is the part behind the last stable boundary.  The merge list
is checked at loading: each merge must join symbols that earlier merges (or single bytes) make, else it is refused.

All words go through the transducer, a word's end being always stable; stretches between white space are remembered with
their ids and what these decode to.  A text is taken in windows that end at blanks, and tokens leave word by word, so beside the
text itself (and the ids, where they are asked for) memory does not grow with its length.  Decoding feeds the ids to a
:class:`Decoder`, which holds what an unfinished character or a blank to come needs and nothing else.

Edge cases: null counts as empty; an empty text gives no ids; strings of special tokens in a text are these tokens;
a lone surrogate cannot occur in Spark strings; equal rows give equal results; rows may repeat ids.
"""

from __future__ import annotations

import codecs
import gc
import hashlib
import json
import os
import re
import struct
import unicodedata
from functools import lru_cache

import numpy as np
import regex
from pyspark.sql import DataFrame, SparkSession

from .common import map_texts, read

MODEL = "word_bpe_49k.json"
#: Fixed value: what Unicode counts as white space.
SPACE = re.compile("[\t-\r \x85\xa0  -     　]+")
#: Stretches remembered by a worker, their longest; characters of a text that are normalised at once, symbols of a word fed at once.
REMEMBERED, SHORT, WINDOW, FED = 150_000, 40, 1 << 16, 4096
#: Symbols of a word's beginning that is remembered; fewer than a merge list's lookahead, or nothing is.
HEAD = 5
#: Width of a token's number beside its merge's place, and what stands for a pair that does not merge.
BITS, NONE = 24, 1 << 62
#: Characters that Python's split takes for white space and Unicode does not.
SEPARATORS = re.compile("[\x1c-\x1f]").search


def model_path(name: str = MODEL) -> str:
    from relshape import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


class Merges:
    """A merge list over integer symbols."""

    def __init__(self, pieces: dict[str, int], merges: list[tuple[str, str]]):
        self.pieces = pieces
        #: Of a pair that merges: its place in the list and the token it makes, in one number.
        self.rank: dict[tuple[int, int], int] = {}
        made: dict[int, int] = {}
        parts: dict[int, tuple[int, int]] = {}
        for n, (a, b) in enumerate(merges):
            left, right, both = pieces[a], pieces[b], pieces[a + b]
            self.rank.setdefault((left, right), n << BITS | both)
            if both not in made:
                made[both], parts[both] = n, (left, right)
        self.symbols: dict[int, tuple[int, ...]] = {}
        for t in sorted(pieces.values()):
            self._spell(t, parts)
        if any(made.get(pieces[x], -1) >= n for n, pair in enumerate(merges) for x in pair):
            raise ValueError("a merge joins symbols that only later merges make")
        self.lookahead = max(map(len, self.symbols.values()), default=1)
        self.sizes = {t: len(s) for t, s in self.symbols.items()}
        self._beside: dict[int, dict[int, bool]] = {}
        self.checked = 0
        #: Spellings of the tokens that merging can give: those that merging their own symbols gives back.
        self.spelled = {s: t for t, s in self.symbols.items() if len(s) == 1 or (t in made and self.merge(list(s)) == [t])}

    def _spell(self, token: int, parts: dict[int, tuple[int, int]]) -> tuple[int, ...]:
        if token not in self.symbols:
            pair = parts.get(token)
            self.symbols[token] = (token,) if pair is None else self._spell(pair[0], parts) + self._spell(pair[1], parts)
        return self.symbols[token]

    def merge(self, ids: list[int]) -> list[int]:
        """Tokens of a whole sequence: the earliest merge of the list is applied, leftmost first, while any applies."""
        get = self.rank.get
        pairs = [get(p, NONE) for p in zip(ids, ids[1:])]
        while pairs:
            best = min(pairs)
            if best == NONE:
                break
            i = pairs.index(best)
            ids[i : i + 2] = [best & (1 << BITS) - 1]
            del pairs[i]
            if i:
                pairs[i - 1] = get((ids[i - 1], ids[i]), NONE)
            if i < len(pairs):
                pairs[i] = get((ids[i], ids[i + 1]), NONE)
        return ids

    def beside(self, token: int) -> dict[int, bool]:
        """What is known of the tokens that may stand before a token; anything may stand before it at a word's start (-1)."""
        return self._beside.setdefault(token, {-1: True})

    def fits(self, left: int, right: int) -> bool:
        """Whether the two tokens may stand side by side."""
        known = self.beside(right)
        got = known.get(left)
        if got is None:
            self.checked += 1
            if self.checked > 1_000_000:
                self.checked = 0
                for k in self._beside.values():
                    k.clear()
                    k[-1] = True
            got = known[left] = self.merge([*self.symbols[left], *self.symbols[right]]) == [left, right]
        return got


class State(dict):
    """A state of the automaton: the symbols' next states, made when first taken, and (size, token, what may stand before it) of the tokens that end here, longest first."""

    __slots__ = ("alphabet", "ends", "text")

    def __init__(self, alphabet: Alphabet, text: str):
        self.alphabet, self.text = alphabet, text
        found = ((len(text) - i, alphabet.tokens.get(text[i:])) for i in range(len(text)))
        self.ends = tuple((n, t, alphabet.merges.beside(t)) for n, t in found if t is not None)

    def __missing__(self, symbol: str) -> State:
        text, a = self.text + symbol, self.alphabet
        while text not in a.begun:
            text = text[1:]
        state = a.states.get(text)
        if state is None:
            state = a.states[text] = State(a, text)
        self[symbol] = state
        return state


class Alphabet:
    """Symbols as characters, and the automaton over the spellings of all tokens."""

    def __init__(self, merges: Merges):
        self.merges = merges
        self.char = {t: chr(0x100 + i) for i, t in enumerate(sorted(s[0] for s in merges.spelled if len(s) == 1))}
        self.tokens = {"".join(map(self.char.__getitem__, s)): t for s, t in merges.spelled.items()}
        self.begun = {s[:n] for s in self.tokens for n in range(len(s) + 1)} | {""}
        self.states: dict[str, State] = {}
        self.start = self.states[""] = State(self, "")


class Transducer:
    """Symbols in (as characters of an alphabet), tokens out as soon as they are stable.

    Every symbol is a token by itself, so each prefix has a last token: the longest that the automaton finds there and that fits the
    last token of the prefix that it leaves."""

    def __init__(self, alphabet: Alphabet):
        self.a, self.m = alphabet, alphabet.merges
        #: Where the machine stands after the first ``HEAD`` symbols of a word: words begin alike.
        self.heads: dict[str, tuple[State, list[int]]] = {}
        self.reset()

    def reset(self) -> None:
        self.state = self.a.start
        self.last: list[int] = [-1]  # the last token of each prefix behind the stable boundary

    def feed(self, symbols: str) -> list[int]:
        """Tokens that are stable now."""
        if HEAD < min(len(symbols), self.m.lookahead) and self.state is self.a.start:
            head = symbols[:HEAD]
            found = self.heads.get(head)
            if found is None:
                self.feed(head)
                if len(self.heads) >= REMEMBERED:
                    self.heads.clear()
                found = self.heads[head] = self.state, self.last
            self.state, self.last = found[0], found[1][:]
            symbols = symbols[HEAD:]
        last, state, fits = self.last, self.state, self.m.fits
        room, n, out = 4 * self.m.lookahead, len(self.last), []
        for symbol in symbols:
            state = state[symbol]
            for size, token, beside in state.ends:
                if size <= n:  # else it would begin before the stable boundary
                    before = last[n - size]
                    ok = beside.get(before)
                    if ok or (ok is None and fits(before, token)):
                        last.append(token)
                        n += 1
                        break
            if n > room:
                out += self._settle(n - self.m.lookahead)
                last = self.last
                n = len(last)
                room = max(4 * self.m.lookahead, n + self.m.lookahead)
        self.state = state
        return out

    def close(self) -> list[int]:
        out = self._tokens(len(self.last) - 1)
        self.reset()
        return out

    def _tokens(self, at: int) -> list[int]:
        """The tokens that lead to a prefix."""
        out, last, sizes = [], self.last, self.m.sizes
        while at > 0:
            token = last[at]
            out.append(token)
            at -= sizes[token]
        out.reverse()
        return out

    def _settle(self, live: int) -> list[int]:
        """Tokens up to the boundary from which all prefixes from ``live`` on descend."""
        last, sizes = self.last, self.m.sizes
        ends = set(range(live, len(last)))
        while len(ends) > 1:
            top = max(ends)
            ends.remove(top)
            ends.add(top - sizes[last[top]])
        cut = ends.pop()
        out = self._tokens(cut)
        if cut:
            self.last = last[cut:]
        return out


#: Packers of up to 64 ids.
_PACKERS = [struct.Struct(f"<{n}I").pack for n in range(64)]


def _pack(ids: list[int]) -> bytes:
    return _PACKERS[len(ids)](*ids) if len(ids) < 64 else struct.pack(f"<{len(ids)}I", *ids)


class WordTokenizer:
    """Byte-level pair encoding with word ends: lower case, white space dropped, words cut by a pattern."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.end = model["end_of_word_suffix"]
        vocab = dict(model["vocab"])
        pairs = [tuple(p) if isinstance(p, list) else tuple(p.split(" ")) for p in model["merges"]]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.merges = Merges({k: v for k, v in vocab.items() if k not in self.special}, pairs)
        self.text_of = {v: k for k, v in {**vocab, **self.special}.items()}
        stands = byte_symbols()
        self.inner = [vocab[c] for c in stands]
        self.final = [vocab[c + self.end] for c in stands]
        alphabet = Alphabet(self.merges)
        self.inner_chars = {b: alphabet.char[t] for b, t in enumerate(self.inner)}
        self.final_chars = [alphabet.char[t] for t in self.final]
        self.stream = Transducer(alphabet)
        pattern = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.words, self.word_by_word = regex.compile(pattern).findall, regex.compile(pattern).finditer
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")")
        self.decoder = Decoder(self.text_of, (spec.get("decoder") or {}).get("type") == "ByteLevel", frozenset(self.special.values()))
        self.known: dict[str, tuple[bytes, str]] = {}
        self.older: dict[str, tuple[bytes, str]] = {}
        self.spoken: dict[str, list[int]] = {}

    def ids(self, word: str):
        """Lists of the ids of a word, each as soon as it is stable."""
        raw = word.encode().decode("latin-1")
        for at in range(0, len(raw) - 1, FED):
            yield self.stream.feed(raw[at : min(at + FED, len(raw) - 1)].translate(self.inner_chars))
        yield self.stream.feed(self.final_chars[ord(raw[-1])]) + self.stream.close()

    def _word(self, word: str) -> list[int]:
        """Ids of a word of a short stretch; marks and particles are remembered."""
        raw = word.encode().decode("latin-1")
        ids = self.stream.feed(raw[:-1].translate(self.inner_chars) + self.final_chars[ord(raw[-1])]) + self.stream.close()
        if len(word) <= 4:
            if len(self.spoken) >= REMEMBERED:
                self.spoken.clear()
            self.spoken[word] = ids
        return ids

    def _learn(self, stretch: str) -> tuple[bytes, str]:
        """Packed ids and decoded text of a short stretch without white space; no word reaches beyond one."""
        known, ids = self.spoken.get, []
        for w in self.words(stretch):
            ids += known(w) or self._word(w)
        got = _pack(ids), self.decoder.inner(ids)
        if len(self.known) >= REMEMBERED:
            self.older, self.known = self.known, {}
        self.known[stretch] = got
        return got

    def _older(self, stretch: str) -> tuple[bytes, str]:
        """What was remembered earlier stays remembered while it is used."""
        got = self.older.get(stretch)
        if got is None:
            return self._learn(stretch)
        self.known[stretch] = got
        return got

    def stretches(self, text: str) -> list[str]:
        """The normalised text, cut at white space."""
        if not text.isascii():
            # Each character for itself: a sigma at a word's end has no form of its own.
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
        text = text.lower()
        return SPACE.sub(" ", text).strip(" ").split(" ") if SEPARATORS(text) else text.split()

    def _long(self, stretch: str):
        """Ids and text of a long stretch, word by word."""
        for w in self.word_by_word(stretch):
            for ids in self.ids(w[0]):
                if ids:
                    yield _pack(ids), self.decoder.inner(ids)

    def encode(self, text: str):
        """Lists of (packed ids, what they decode to behind other text), in order."""
        for window in windows(text):
            for part in self.cut.split(window) if "<|" in window else (window,):
                if part in self.special:
                    token = self.special[part]
                    yield [(_pack([token]), self.decoder.inner([token]))]
                    continue
                found = self.stretches(part)
                if max(map(len, found), default=0) <= SHORT:
                    known = self.known.get
                    yield [known(w) or self._older(w) for w in found if w]
                    continue
                for w in found:
                    if len(w) > SHORT:
                        for piece in self._long(w):
                            yield [piece]
                    elif w:
                        yield [self.known.get(w) or self._older(w)]

    def decode(self, ids) -> str:
        """The ids' text."""
        return self.decoder.first(self.decoder.inner(ids))


def windows(text: str):
    """A text in parts that end with a blank: nothing is normalised or tokenised across one."""
    start = 0
    while len(text) - start > WINDOW:
        end = text.find(" ", start + WINDOW) + 1
        if not end:
            break
        yield text[start:end]
        start = end
    yield text[start:] if start else text


class Decoder:
    """Tokens to text, token by token.

    A vocabulary with a byte-level decoder gives bytes, and an unfinished character waits for the rest of them.  A vocabulary without
    decoder gives the tokens' own strings, and a blank waits for the next one."""

    def __init__(self, text_of: dict[int, str], to_bytes: bool, special: frozenset[int] = frozenset()):
        self.text_of, self.to_bytes, self.special = text_of, to_bytes, special
        self.byte = {c: b for b, c in enumerate(byte_symbols())}
        self.state = codecs.getincrementaldecoder("utf-8")("replace")
        self.began = False
        #: What a token of a vocabulary without decoder adds once text has begun.
        self.added = {t: " " + x for t, x in text_of.items()}

    def feed(self, token: int) -> str:
        text = self.text_of.get(token)
        if text is None:
            return ""
        if not self.to_bytes:
            text = self.added[token] if self.began else text
        elif token in self.special:
            text = self.close() + text
        else:
            text = self.state.decode(bytes(self.byte[c] for c in text))
        self.began = True
        return text

    def close(self) -> str:
        done = self.state.decode(b"", True)
        self.state.reset()
        self.began = False
        return done

    def inner(self, ids) -> str:
        """What ids give behind other text: the machine starts as if some had gone before."""
        self.began = True
        if not self.to_bytes:
            return "".join([self.added[i] for i in ids if i in self.added])
        return "".join(map(self.feed, ids)) + self.close()

    def first(self, text: str) -> str:
        """The text of :meth:`inner` where nothing goes before."""
        return text if self.to_bytes else text[1:]


@lru_cache(maxsize=2)
def tokenizer(path: str) -> WordTokenizer:
    made = WordTokenizer(path)
    gc.freeze()  # the collector need not go through the vocabulary again and again
    return made


SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def encode_documents(docs: DataFrame, path: str | None = None, with_ids: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """Token counts and digests of each text, or with ``with_ids`` the ids themselves beside the kept columns."""
    path = path or model_path()

    def make():
        t = tokenizer(path if os.path.exists(path) else model_path(os.path.basename(path)))

        def digests(doc_ids, texts):
            counts, ids, back = [], [], []
            for text in texts:
                n, packed_hash, text_hash = 0, hashlib.sha256(), hashlib.sha256()
                for pieces in t.encode(text):
                    if not pieces:
                        continue
                    packed, decoded = b"".join(p[0] for p in pieces), "".join(p[1] for p in pieces)
                    text_hash.update((decoded if n else t.decoder.first(decoded)).encode())
                    packed_hash.update(packed)
                    n += len(packed) // 4
                counts.append(n)
                ids.append(packed_hash.hexdigest())
                back.append(text_hash.hexdigest())
            return doc_ids, counts, ids, back

        def whole(doc_ids, texts, *kept):
            counts, ids, back = [], [], []
            for text in texts:
                pieces = [p for found in t.encode(text) for p in found]
                packed = b"".join(p[0] for p in pieces)
                counts.append(len(packed) // 4)
                ids.append(np.frombuffer(packed, "<i4"))
                back.append(t.decoder.first("".join(p[1] for p in pieces)))
            return doc_ids, texts, *kept, counts, ids, back

        return whole if with_ids else digests

    if with_ids:
        kinds = dict(docs.dtypes)
        schema = ", ".join(f"`{c}` {kinds[c]}" for c in ("doc_id", "text", *keep)) + ", n_tokens long, ids array<int>, decoded string"
        return map_texts(docs, make, schema, keep=keep)
    return map_texts(docs, make, SCHEMA)


def op4_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests of each document's ids and of what they decode to."""
    return encode_documents(read(spark, sf_dir, "documents").select("doc_id", "text"))
