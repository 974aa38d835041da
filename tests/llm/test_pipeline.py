"""The pipeline and its operators against brute force, on the small table and on awkward rows."""

import random
import re
import sys

import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from relshape.llm import bpe
from relshape.llm.langid import Encoder, fit_prototypes
from relshape.llm.minhash import jaccard_classes, op1_jaccard_join, prefix_depth
from relshape.llm.components import connected_components

from .conftest import tables
from .test_native import spans_of, tokens as bench_words, windows_of

sys.path.insert(0, str(__import__("pathlib").Path(__file__).parents[2]))


def shingles(text):
    w = re.findall(r"\w+", (text or "").lower())
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute(rows):
    """(root, links) of each (id, text) by comparing all pairs."""
    sets = [shingles(t) for _, t in rows]
    links, up = [0] * len(rows), list(range(len(rows)))

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j]:
                k = len(sets[i] & sets[j])
                if k >= 0.8 * (len(sets[i]) + len(sets[j]) - k) - 1e-9:
                    links[i] += 1
                    links[j] += 1
                    a, b = top(i), top(j)
                    if a != b:
                        a, b = sorted((a, b), key=lambda x: rows[x][0])
                        up[b] = a
    return {rows[i][0]: (rows[top(i)][0], links[i]) for i in range(len(rows))}


def test_join_equals_brute_force(spark, sf):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = {r.doc_id: (r.class_id, r.n_links) for r in op1_jaccard_join(spark, sf).collect()}
    assert got == brute(docs)
    assert prefix_depth() == 6 and prefix_depth(threshold=0.9) == 8 and prefix_depth(trees=6) < 6


@pytest.mark.parametrize("hot", [100, 1 << 30])
def test_join_of_a_large_group_is_whole(spark, monkeypatch, hot):
    """Many near copies, dealt out in several blocks, with cliques and without."""
    from relshape.llm import minhash

    monkeypatch.setattr(minhash, "BLOCK_DOCS", 64)
    monkeypatch.setattr(minhash, "HOT", hot)
    rng = random.Random(4)
    base = [f"w{i}" for i in range(120)]
    rows = []
    for i in range(400):
        w = list(base)
        for _ in range(rng.randint(0, 3)):
            w[rng.randrange(len(w))] = f"x{rng.randrange(1000)}"
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.key: (r.class_id, r.n_links) for r in jaccard_classes(df).collect()}
    want = brute(rows)
    assert {k: v[0] for k, v in got.items()} == {k: v[0] for k, v in want.items()}
    missing = sum(v[1] for v in want.values()) - sum(v[1] for v in got.values())
    assert 0 <= missing <= 0.002 * sum(v[1] for v in want.values())


def test_join_awkward_rows(spark):
    rows = [(1, None), (2, ""), (3, "!!"), (4, "one two"), (5, "One  two!"), (6, "a b c d e f"), (6, "a b c d e f"), (None, "a b c d e f"), (7, "x " * 3000), (8, "x x x x x x")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("fp", F.lit("clash"))
    got = {}
    for r in jaccard_classes(df).collect():
        got.setdefault(r.key, []).append((r.class_id, r.n_links, r.copies))
    assert got[1] == got[2][:1] == [(1, 0, 1)] or (got[1], got[2]) == ([(1, 0, 1)], [(2, 0, 1)])
    assert got[5] == [(4, 1, 2)] and got[8] == [(7, 1, 2)] and len(got[6]) == 1 and got[6][0][1] == 1
    assert jaccard_classes(df.limit(0)).count() == 0


def test_join_repeated_rows_and_ids(spark):
    """A repeated row is one document; an id with two texts is two, and what is linked to one is not linked to the other."""
    a = " ".join(f"w{i}" for i in range(60))
    b = a + " end"
    c = " ".join(f"v{i}" for i in range(60))
    got = {}
    df = spark.createDataFrame([(1, a)] * 3 + [(2, b)], "doc_id long, text string")
    rows = jaccard_classes(df).collect()
    assert sorted((r.key, r.class_id, r.n_links, r.copies, r.stays) for r in rows) == [(1, 1, 1, 1, True), (2, 1, 1, 1, False)]
    df = spark.createDataFrame([(1, a), (1, c), (2, b), (3, c + " end"), (4, c + "!"), (4, "")], "doc_id long, text string")
    for r in jaccard_classes(df).collect():
        got.setdefault(r.key, []).append((r.class_id, r.n_links, r.copies, r.stays))
    assert sorted(got[1]) == [(1, 1, 1, True), (1, 2, 2, True)] and got[2] == [(1, 1, 1, False)] and got[3] == [(1, 2, 1, False)]
    assert sorted(got[4]) == [(1, 2, 2, False), (4, 0, 1, True)]
    df = spark.createDataFrame([(-5, a), (-9, b), (2**62, a)], "doc_id long, text string")
    assert sorted((r.key, r.class_id, r.n_links, r.rep) for r in jaccard_classes(df).collect()) == [(-9, -9, 2, -9), (-5, -9, 2, -5), (2**62, -9, 2, -5)]


def test_walk_depth_follows_the_data(spark):
    """Close copies end the walk at full depth, links near the threshold shorten the prefixes."""
    rng = random.Random(8)

    def group(edits, size):
        base = [f"w{rng.randrange(10**6)}" for _ in range(200)]
        for _ in range(size):
            w = list(base)
            for at in rng.sample(range(0, 200, 10), edits):
                w[at] = f"x{rng.randrange(10**6)}"
            yield " ".join(w)

    depth = {}
    for edits in (1, 2):
        rows = [(i, t) for i, t in enumerate(t for _ in range(30) for t in group(edits, 12))]
        found = jaccard_classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()
        want = brute(rows)
        depth[edits] = found[0].depth
        links = sum(w[1] for w in want.values())
        assert links > 2000 and found[0].recall >= 0.999 and sum(r.n_links for r in found) >= 0.999 * links and all(r.n_links <= want[r.key][1] for r in found)
    assert depth[1] == 8 and depth[2] < 8


def test_components(spark):
    edges = [(i, i + 1) for i in range(100, 160)] + [(7, 3), (3, 9), (9, 9), (50, 51), (51, 50)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 100 for i in range(100, 161)} | {3: 3, 7: 3, 9: 3} | {50: 50, 51: 50}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def speaks(text, langs, prototypes):
    """Whether a text has a language: short ones with a letter do, longer ones by their best cosine."""
    e = Encoder()
    got = dict(e.bundles([text or ""]))
    if not got or not langs:
        return bool(got)
    return e.grams(text)[1].sum() < 100 or max(p @ got[0] / np.linalg.norm(got[0]) for p in prototypes) >= 3.5 / 32


def expected(rows, benchmark, langs, prototypes):
    """What the pipeline leaves: id, redacted text, ids."""
    lib = Tokenizer.from_file(bpe.model_path())
    seen = [(i, t) for i, t in dict.fromkeys(rows) if speaks(t, langs, prototypes)]
    groups = brute(seen)
    windows = windows_of(benchmark)
    out = {}
    for i, t in seen:
        w = bench_words(t)
        if groups[i][0] != i or any(tuple(w[s : s + n]) in windows for n in {len(k) for k in windows} for s in range(len(w) - n + 1)):
            continue
        at, parts = 0, []
        for s, _, kind, e in spans_of(t):
            if s >= at:
                parts += [t[at:s], f"<{kind}>"]
            at = max(at, e)
        text = "".join(parts) + t[at:]
        out[i] = (text, lib.encode(text, add_special_tokens=False).ids)
    return out


def test_pipeline_equals_brute_force(spark, sf, tmp_path):
    import corpus_pipeline

    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    bench = [tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    # Documents of no language, as the given tables have none: random letters, and a script that nothing was learned of.
    rng = random.Random(3)
    foreign = [(10**6 + i, "".join(rng.choice(a) for _ in range(700))) for i, a in enumerate(["bcdfghjklmnpqrstvwxz ", "абвгдежзиклмн ", "漢字仮名交文日本語 "])]
    frame = spark.read.parquet(f"{sf}/documents.parquet")
    more = spark.createDataFrame([(*r, None, "s", 700) for r in foreign], "doc_id long, text string, lang string, source string, n_chars long")
    folder = tables(spark, tmp_path, documents=frame.unionByName(more), benchmark=spark.read.parquet(f"{sf}/benchmark.parquet"))
    model = fit_prototypes(spark.read.parquet(f"{folder}/documents.parquet").select("doc_id", "text", "lang"))
    assert not any(speaks(t, *model) for _, t in foreign)
    want = expected(docs + foreign, bench, *model)
    got = {r.doc_id: r for r in corpus_pipeline.run(spark, folder).collect()}
    assert got.keys() == want.keys()
    different = 0
    for i, (text, ids) in want.items():
        assert got[i].n_chars == len(got[i].text) and got[i].n_tokens == len(got[i].ids)
        different += (got[i].text, list(got[i].ids)) != (text, ids)
    assert different == 0


@pytest.mark.parametrize("empty", [False, True])
def test_pipeline_awkward_rows(spark, tmp_path, empty):
    import corpus_pipeline

    rows = [(1, None), (2, ""), (3, "123"), (4, "mail a@b.cc now then here"), (4, "mail a@b.cc now then here"), (5, "mail a@b.cc now then here"), (6, "bench word passage"), (7, "ok " * 20000 + "end"), (8, "a long text of its own, " * 9), (8, "a long text of its own! " * 9), (8, "zeta eta theta iota kappa")]
    docs = spark.createDataFrame([] if empty else [(*r, "en", "s", 1, "extra") for r in rows], "doc_id long, text string, lang string, source string, n_chars long, h string")
    folder = tables(spark, tmp_path, documents=docs, benchmark=spark.createDataFrame([(1, "bench word")], "item_id long, text string"))
    rows = corpus_pipeline.run(spark, folder).collect()
    got = {r.doc_id: r for r in rows}
    assert sorted(r.doc_id for r in rows) == ([] if empty else [4, 7, 8, 8])
    if not empty:
        assert got[4].text == "mail <email> now then here" and got[4].h == "extra"
