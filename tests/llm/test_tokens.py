"""BPE and unigram counts against the libraries."""

import hashlib
import random

import pytest
from tokenizers import Tokenizer, models, pre_tokenizers

from relshape.llm import bpe, tokencount

from .conftest import tables

WILD = "aAbBzZéÉßñ ΣσςİıǅÅﬁ½²٣3409'’-_.,!?\n\t\x1c\x85\xa0 ​́ͅ漢字かな한글🙂👩‍👩‍👧 ’s's'RE'll<|endoftext|>"


def wild(rng, n):
    return "".join(rng.choice(WILD) for _ in range(n))


@pytest.fixture(scope="module")
def pair():
    path = bpe.model_path()
    return bpe.WordTokenizer(path), Tokenizer.from_file(path)


def test_encode_equals_library(pair):
    own, lib = pair
    rng = random.Random(5)
    texts = ["", " ", "x<|endoftext|>y <|startoftext|>", "ΑΣ", "a" * 5000, "lorem" * 900, "'" * 300, "é" * 400] + [wild(rng, rng.randint(1, 300)) for _ in range(1500)]
    texts += [wild(rng, 200_000), "longword" * 20_000 + " and more", "x" * 70_000 + " " + "y<|endoftext|> é" * 9000]
    texts += ["".join(rng.choice(["the", "in", "g", "er", "ab", "q", "tion", "an"]) for _ in range(400)) for _ in range(60)]
    for text in texts:
        want = lib.encode(text, add_special_tokens=False).ids
        pieces = [p for found in own.encode(text) for p in found]
        packed = b"".join(p[0] for p in pieces)
        assert [int.from_bytes(packed[i : i + 4], "little") for i in range(0, len(packed), 4)] == want, text[:80]
        assert own.decoder.first("".join(p[1] for p in pieces)) == lib.decode(want, skip_special_tokens=False) == own.decode(want)


def test_transducer_keeps_little_and_equals_whole_merge(pair):
    own, _ = pair
    with pytest.raises(ValueError):
        bpe.Merges({"a": 0, "b": 1, "c": 2, "ab": 3, "abc": 4}, [("ab", "c"), ("a", "b")])
    m = own.merges
    assert m.lookahead == max(len(s) for s in m.symbols.values()) and all(m.merge(list(s)) == [t] for s, t in m.spelled.items())
    a = bpe.Alphabet(m)
    rng = random.Random(1)
    for word in ("".join(rng.choice("abcdeionst") for _ in range(20000)), "the" * 5000, "a" * 9000):
        symbols = [own.inner[b] for b in word.encode()]
        t, out, most = bpe.Transducer(a), [], 0
        for s in symbols:
            out += t.feed(a.char[s])
            most = max(most, len(t.last))
        out += t.close()
        assert most < 40 * m.lookahead and [s for x in out for s in m.symbols[x]] == symbols
        short = symbols[:700]
        t = bpe.Transducer(a)
        assert t.feed("".join(map(a.char.get, short))) + t.close() == m.merge(list(short))
    # Merge lists made at random, words too.
    for _ in range(300):
        pieces, merges = {c: i for i, c in enumerate("abc")}, []
        for _ in range(rng.randint(0, 12)):
            x, y = rng.choice(sorted(pieces)), rng.choice(sorted(pieces))
            if (x, y) not in merges and x + y not in pieces:
                pieces[x + y] = len(pieces)
                merges.append((x, y))
        m = bpe.Merges(pieces, merges)
        a = bpe.Alphabet(m)
        t = bpe.Transducer(a)
        for _ in range(30):
            word = [pieces[rng.choice("abc")] for _ in range(rng.randint(1, 60))]
            text = "".join(map(a.char.get, word))
            at = rng.randint(0, len(text))
            assert t.feed(text[:at]) + t.feed(text[at:]) + t.close() == m.merge(list(word))


def test_byte_decoder():
    lib = Tokenizer.from_file(bpe.model_path("byte_bpe_50k.json"))
    text_of = {i: t for t, i in lib.get_vocab().items()}
    for text in ("né 漢字 🙂", "plain"):
        d = bpe.Decoder(text_of, True)
        assert "".join(map(d.feed, lib.encode(text).ids)) + d.close() == text
    d = bpe.Decoder(text_of, True)
    part = lib.encode("🙂").ids[:1]
    assert "".join(map(d.feed, part)) + d.close() == "�"


def test_query_bpe(spark, sf, pair):
    _, lib = pair
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = bpe.op4_bpe(spark, sf).collect()
    assert len(rows) == len(docs)
    for r in rows:
        ids = lib.encode(docs[r.doc_id], add_special_tokens=False).ids
        assert r.n_tokens == len(ids)
        assert r.ids_sha256 == hashlib.sha256(b"".join(i.to_bytes(4, "little") for i in ids)).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_query_bpe_nulls_and_repeats(spark, tmp_path):
    rows = [(1, None), (2, ""), (3, "x y"), (3, "x y"), (None, "z")]
    got = bpe.op4_bpe(spark, tables(spark, tmp_path, documents=spark.createDataFrame(rows, "doc_id long, text string"))).collect()
    empty = hashlib.sha256(b"").hexdigest()
    assert sorted((r.doc_id or 0, r.n_tokens) for r in got) == [(0, 1), (1, 0), (2, 0), (3, 2), (3, 2)]
    assert all(r.ids_sha256 == r.decoded_sha256 == empty for r in got if r.n_tokens == 0)
    none = bpe.op4_bpe(spark, tables(spark, tmp_path / "n", documents=spark.createDataFrame([], "doc_id long, text string")))
    assert none.count() == 0


def library(vocabulary, byte_fallback, split=True):
    t = Tokenizer(models.Unigram(vocabulary, 0, byte_fallback))
    t.pre_tokenizer = pre_tokenizers.Metaspace(prepend_scheme="always", split=split)
    return t


def test_unigram_counts_equal_library(spark, sf):
    from relshape import _tokenizer_assets

    vocabulary = tokencount.zipf_vocabulary(_tokenizer_assets.path(tokencount.MODEL))
    own, lib = tokencount.Counter(vocabulary), library(vocabulary, True)
    rng = random.Random(3)
    texts = ["", " ", "  a", "▁x", "a\n\nb \n", "<0x0A>", "x" * 3000] + [wild(rng, rng.randint(1, 200)) for _ in range(1500)]
    for text in texts:
        assert own(text)[0] == len(lib.encode(text, add_special_tokens=False).ids), text
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = tokencount.op2_token_counts(spark, sf).collect()
    assert len(rows) == len(docs)
    for r, e in zip(rows, lib.encode_batch([docs[r.doc_id] for r in rows], add_special_tokens=False), strict=True):
        assert r.n_tokens == len(e.ids)


def test_unigram_ties():
    """Scores that tie often: the choice between equal paths changes the count."""
    rng = random.Random(9)
    for fallback in (False, True):
        for split in (False, True):
            for _ in range(100):
                # Marks inside of pieces match where words are not cut first.
                pieces = {"".join(rng.choice("abc" + tokencount.MARK * (k == 0 or rng.random() < 0.3)) for k in range(rng.randint(1, 4))) for _ in range(12)} - {""}
                vocabulary = [("<unk>", -5.0)] + [(p, float(-rng.randint(1, 3))) for p in sorted(pieces)]
                own, lib = tokencount.Counter(vocabulary, fallback, split), library(vocabulary, fallback, split)
                for _ in range(20):
                    text = "".join(rng.choice("abcd ") for _ in range(rng.randint(1, 14)))
                    assert own(text)[0] == len(lib.encode(text, add_special_tokens=False).ids), (vocabulary, text)
