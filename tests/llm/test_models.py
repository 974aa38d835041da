"""Learned operators on held-out rows, nearest neighbours against brute force, and awkward rows for all of them."""

import zlib

import numpy as np
import pytest

from relshape.llm.ann import nearest, op7_nearest
from relshape.llm.langid import Encoder, op9_language_id
from relshape.llm.quality import op10_quality
from relshape.llm.toxicity import fit, nnpu, op6_toxicity

from .conftest import tables

DOCS = "doc_id long, text string, lang string"
ODD = [(1, None, "en"), (2, "", "en"), (3, "12 !!", None), (4, "x", "xx"), (5, "hello there people", "en"), (5, "hello there people", "en"), (None, "who knows", None), (6, "word " * 30000, "en"), (7, "bonjour à tous les gens", "fr")]
LABELS = [(i, i % 2, (i + 1) % 2) for i in range(1, 8)]


def crc(i, n):
    return zlib.crc32(str(i).encode()) % n


def test_language(spark, sf):
    truth = {r.doc_id: r.lang for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = op9_language_id(spark, sf).collect()
    assert len(rows) == len(truth) and all(r.held_out == (crc(r.doc_id, 4) == 2) and 0 <= r.score <= 1 for r in rows)
    held = [r for r in rows if r.held_out]
    assert np.mean([r.lang_pred == truth[r.doc_id] for r in held]) > 0.97


def test_rejected_languages(spark):
    """Texts of no learned language go once they are long enough to tell; learned languages stay, also short."""
    import random

    from relshape.llm.langid import fit_prototypes, keep_identified

    rng = random.Random(2)
    words = {"en": "the and of to in is that it was for on with as be at by from".split(), "fr": "le la et les des est une que dans pour qui sur pas avec".split()}
    text = lambda lang, n: " ".join(rng.choice(words[lang]) for _ in range(n))
    noise = lambda n, a="bcdfghjklmnpqrstvwxz ": "".join(rng.choice(a) for _ in range(n))
    rows = [(i, text(lang, 80), lang) for i, lang in enumerate(["en", "fr"] * 20)]
    rows += [(100, noise(600), None), (101, noise(600, "абвгдежзиклмн "), None), (102, noise(20), None), (103, text("en", 3), None), (104, text("fr", 400), None), (105, "1 2", None), (None, None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = fit_prototypes(docs)
    left = {r.doc_id for r in keep_identified(docs, *model).collect()}
    assert left == set(range(40)) | {102, 103, 104}
    assert {r.doc_id for r in keep_identified(docs, [], model[1][:0]).collect()} == {i for i, t, _ in rows if i is not None} - {105}
    assert keep_identified(docs.limit(0), *model).count() == 0


def test_samples_are_bounded(spark):
    """Null ids, repeated ids and repeated rows do not swell a sample; bytes bound it."""
    from relshape.llm.sampling import labelled, unlabelled

    rows = [(None, f"text {i}") for i in range(3000)] + [(7, f"other {i}") for i in range(3000)] + [(8, "same")] * 3000 + [(i, "x" * 100) for i in range(100, 400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    pool = unlabelled(docs, 500, docs.count())
    assert 300 <= len(pool) <= 500 and pool == unlabelled(docs, 500, docs.count()) and pool.count("same") <= 1
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)] + [(None, 1)], "doc_id long, y int")
    found = labelled(docs, labels, "y", 60)
    assert all(30 <= sum(r[2] == y for r in found) <= 60 for y in (0, 1)) and all(i % 2 == y for i, _, y in found)
    assert sum(len(t) for _, t, _ in labelled(docs, labels, "y", 60, most_bytes=4000)) <= 4000
    assert labelled(docs, labels.limit(0), "y", 60) == []


def test_vectors_bind_and_bundle():
    e = Encoder(256)
    codes, counts = e.grams("Ab 1-ab")
    assert counts.sum() == 5 and len(codes) == 3  # _ab and ab_ twice, b_a once
    v = e.vectors(codes)
    assert set(np.unique(v)) == {-1, 1}
    (one,) = [x for _, x in e.bundles(["Ab 1-ab"])]
    assert np.array_equal(one, counts @ v.astype(float))
    many = dict(e.bundles(["ab", "", "漢字かな", "Ab 1-ab"], most=2))
    assert set(many) == {0, 2, 3} and np.array_equal(many[3], one)


@pytest.mark.parametrize("query,label,parts,held,least", [(op10_quality, "quality", 4, 2, 0.85), (op6_toxicity, "toxic", 5, 0, 0.9)])
def test_classifiers(spark, sf, query, label, parts, held, least):
    truth = {r.doc_id: r[label] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    cut = 0.7 if label == "quality" else 0.5
    rows = query(spark, sf).collect()
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count()
    assert all(r.held_out == (crc(r.doc_id, parts) == held) and 0 <= r.score <= 1 and r.predicted == (r.score >= cut) for r in rows)
    assert np.mean([r.predicted == truth[r.doc_id] for r in rows if r.held_out and r.doc_id in truth]) > least
    again = {r.doc_id: r.score for r in query(spark, sf).collect()}
    assert all(again[r.doc_id] == r.score for r in rows)


@pytest.mark.parametrize("query", [op9_language_id, op10_quality, op6_toxicity])
def test_awkward_rows(spark, tmp_path, query):
    def run(docs, labels):
        import uuid

        folder = tables(
            spark, tmp_path / uuid.uuid4().hex, documents=spark.createDataFrame(docs, DOCS).selectExpr("*", "1 AS score", "'x' AS held_out"), labels=spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
        )
        return query(spark, folder).collect()

    rows = run(ODD, LABELS)
    assert len(rows) == len(ODD) and all(0 <= r.score <= 1 for r in rows)
    assert len({tuple(r) for r in rows if r.doc_id == 5}) == 1
    if query is op9_language_id:
        assert {r.lang_pred for r in rows if r.doc_id in (1, 2, 3)} == {"und"}
    assert run([], []) == []
    assert len(run(ODD, [])) == len(ODD)
    assert len(run(ODD, [(5, None, None)])) == len(ODD)


def test_quality_reads_whole_texts(monkeypatch):
    """The last bytes of a text count, and every sampled text gives to the dictionary."""
    from relshape.llm import quality

    rng = np.random.default_rng(1)
    noise = lambda n: bytes(rng.integers(97, 123, n, dtype=np.uint8))
    for n in (0, 1, 255, 256, 2047, 2048, 2049, 2303, 2304, 4097, 9000):
        raw = noise(n)
        parts = quality._stretches(raw)
        assert b"".join(parts) == raw and all(len(s) >= 256 for s in parts[1:])
    packer = quality.Packer(b"good words of a good text " * 40, b"win cash now click here " * 40)
    for n in (2048, 4096):
        head = noise(n).decode()
        one, two = packer.evidence(head + "a" * 255), packer.evidence(head + ("win cash now click here " * 40)[:210])
        assert one[0] != two[0] and one[3] != two[3]
    monkeypatch.setattr(quality, "TRAINED", 3)
    texts = ["a" * 2048 * 50, "b" * 100, "c" * 2048 * 2 + "d" * 255]
    parts = quality._training_parts(texts)
    assert {s[:1] for s in parts} == {b"a", b"b", b"c"} and len(parts) == 9 and parts[-1].endswith(b"d")
    assert quality._training_parts([]) == [] and quality._training_parts(["", "x"]) == [b"x"]


@pytest.mark.parametrize("text", ["", "word", "the end " * 3, "ab " * 900, "noise qzx 91 " * 400])
def test_scores_follow_their_definitions(text):
    """Scores of each model against a plain computation from its parts."""
    import zstandard

    from relshape.llm import quality, toxicity
    from relshape.llm.langid import letter_vector

    good, bad = [f"a quiet story number {i} about the sea and the hills" * 9 for i in range(40)], [f"win cash now {i} click here $$$" * 9 for i in range(40)]
    model = quality.fit([(i, t, y) for i, (t, y) in enumerate([(t, 1) for t in good] + [(t, 0) for t in bad])], 0.8)

    def packed(part, d):
        return len(zstandard.ZstdCompressor(level=3, dict_data=d and zstandard.ZstdCompressionDict(d), write_content_size=False, write_dict_id=False).compress(part))

    raw = text.encode()
    cuts = [*range(0, len(raw), 2048), len(raw)]
    if len(cuts) > 2 and cuts[-1] - cuts[-2] < 256:
        del cuts[-2]
    parts = [raw[a:b] for a, b in zip(cuts, cuts[1:])]
    sizes = [(len(p), packed(p, model.good), packed(p, model.bad), packed(p, None)) for p in parts]
    x = []
    for by in (0, 3):
        each = [(g - b) / (n, g, b, k)[by] for n, g, b, k in sizes]
        x += [sum(g - b for _, g, b, _ in sizes) / sum(s[by] for s in sizes), min(each), max(each)] if parts else [0, 0, 0]
    z = np.clip((np.array(x) - model.mean) / model.scale, -6, 6)
    terms = [1.0, *z, *(z[i] * z[j] for i in range(6) for j in range(i, 6))]
    want = 1 / (1 + np.exp(-np.clip(np.dot(terms, model.weights), -30, 30)))
    assert quality.Quality.scores(model, quality.Packer(model.good, model.bad), [text])[0] == pytest.approx(want, abs=1e-9)

    m = toxicity.Model({"word": 1.5, "4:nois": 2.0, "5:noise": -0.5, "end": 0.25}, -1.0, 2.0, 0.5)
    seen = {"word": 1.5 * ("word" in text.split()), "noise": 2.0 * 0, "end": 0.25 * ("end" in text.split())}
    seen["noise"] = 2.0 if "noise" in text else 0.0  # five letters: a beginning of four, none of five
    assert m.score(text) == pytest.approx(1 / (1 + np.exp(-(2.0 * (-1.0 + sum(seen.values())) + 0.5))))

    e = Encoder(128)
    padded = "\0" + "".join(c if c.isalpha() else "\0" for c in text.lower()) + "\0"
    while "\0\0" in padded:
        padded = padded.replace("\0\0", "\0")
    sums = np.zeros(128)
    for i in range(len(padded) - 2):
        sums += np.prod([np.roll(letter_vector(ord(padded[i + k]), 128, e.seed), 2 - k) for k in range(3)], axis=0)
    got = dict(e.bundles([text]))
    assert np.array_equal(got[0], sums) if any(c.isalpha() for c in text) else not got


def test_nnpu_separates():
    rng = np.random.default_rng(0)
    noise = lambda: rng.integers(1, 50, 6)
    positive = [np.unique(np.append(noise(), 0)) for _ in range(80)]
    unlabelled = [np.unique(noise()) for _ in range(360)] + [np.unique(np.append(noise(), 0)) for _ in range(40)]
    w, _ = nnpu(positive, unlabelled, 50, 0.1)
    assert w[0] > 3 * np.abs(w[1:]).max()
    m = fit(["bad thing"] * 9 + ["bad word"] * 9, ["good day to you"] * 95 + ["bad day"] * 5, 0.05)
    assert m.raw("so bad") > m.raw("so good")


def brute(rows, queries, k):
    usable = {}
    for i, v in rows:
        if i is not None and v is not None and len(v) == 2 and all(x is not None and np.isfinite(x) for x in v) and any(v):
            usable[i] = np.array(v, float)
    out = {}
    for q in queries:
        if q in usable:
            found = sorted((-float(usable[q] @ v), i) for i, v in usable.items() if i != q)[:k]
            out[q] = [(i, -s) for s, i in found]
    return out


def test_nearest_awkward_rows(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [0.0, 1.0]), (3, None), (4, []), (5, [0.0, 0.0]), (6, [nan, 1.0]), (7, [inf, 1.0]), (8, [None, 1.0]), (9, [1.0, 2.0, 3.0]), (20, [0.5, 0.5]), (None, [1.0, 1.0]), (40, [-1.0, -0.0]), (20, [0.5, 0.5])]
    rows += [(i, [0.25, 0.25]) for i in range(100, 160)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").selectExpr("*", "1 AS rank")
    ids = [0, 3, 5, 6, 20, 40, 100, 140]
    got = {}
    for r in nearest(df, df.where(df.vec_id.isin(ids)).select("vec_id"), 20).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    want = brute(rows, ids, 20)
    assert got.keys() == want.keys()
    for q, found in want.items():
        assert [(i, pytest.approx(s)) for i, s in found] == [(i, s) for _, i, s in sorted(got[q])]
        assert [r for r, _, _ in sorted(got[q])] == list(range(1, len(found) + 1))
    assert nearest(df.limit(0), df.limit(0).select("vec_id")).count() == 0


def test_queue_gives_leaves_best_first():
    """The queue's order is that of the leaves' costs; each class has one leaf in each tree."""
    from relshape.llm.ann import calibrate, grow

    rng = np.random.default_rng(3)
    x = rng.standard_normal((900, 12))
    forest = grow(x, 3, 5)
    leaf = forest.leaves(x)
    assert leaf.shape == (900, 3) and all((leaf[:, t] >> 5 == t).all() for t in range(3)) and np.bincount(leaf.ravel()).min() > 15
    q = x[:7]
    order = forest.search(q, forest.spread)
    for i in range(7):
        cost = np.zeros(forest.spread)
        for t in range(3):
            for n in range(32):
                for level in range(5):
                    above, right = n >> (5 - level), n >> (4 - level) & 1
                    side = float(q[i] @ forest.normals[level][t][above] - forest.thresholds[level][t][above])
                    cost[t * 32 + n] += side**2 if (side > 0) != bool(right) else 0.0
        assert sorted(order[i]) == list(range(96)) and np.all(np.diff(cost[order[i]]) > -1e-9)
        assert set(order[i][:3]) == set(leaf[i])
    calibrate(forest, x, 10, 0.9)
    assert 3 <= forest.probes < 96 and np.array_equal(forest.search(q), order[:, : forest.probes])


def recall_of(spark, rows, v, ids, queries, **options):
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = {}
    for r in nearest(df, df.where(df.vec_id.isin(queries)).select("vec_id"), 20, **options).collect():
        got.setdefault(r.query_id, {})[r.vec_id] = r.score
    hits = 0
    for q in queries:
        at = list(ids).index(q)
        s = v @ v[at]
        best = [i for i in np.lexsort((ids, -s)) if i != at][:20]
        hits += len(set(ids[best]) & got[q].keys())
        assert len(got[q]) == 20 and all(abs(got[q][i] - s[list(ids).index(i)]) < 1e-6 for i in got[q])
    return hits / (20 * len(queries))


@pytest.mark.parametrize("clustered", [False, True])
def test_recall_in_deep_forests(spark, monkeypatch, clustered):
    """Several groups and blocks of a deep forest; vectors in clusters need a small share of it."""
    from relshape.llm import ann

    monkeypatch.setattr(ann, "BLOCK", 500)
    rng = np.random.default_rng(4)
    v = rng.standard_normal((4000, 24))
    if clustered:
        v = rng.standard_normal((60, 24))[rng.integers(0, 60, 4000)] * 3 + 0.3 * v
    v = v.astype(np.float32).astype(float)
    ids = np.arange(4000) * 3
    seen = []
    real = ann.calibrate
    monkeypatch.setattr(ann, "calibrate", lambda forest, *a, **k: (real(forest, *a, **k), seen.append((forest.depth, forest.probes / forest.spread))))
    got = recall_of(spark, [(int(i), x.tolist()) for i, x in zip(ids, v)], v, ids, [int(i) for i in ids[::80]], leaf=64, sample=2000)
    (depth, share), = seen
    assert got >= 0.9 and depth >= 5
    if clustered:
        assert share < 0.15


def test_recall(spark):
    folder = "/root/testdata/sf0.1"
    e = spark.read.parquet(f"{folder}/embeddings.parquet").select("vec_id", "embedding").collect()
    ids = np.array([r.vec_id for r in e])
    v = np.array([r.embedding for r in e], float)
    got = {}
    for r in op7_nearest(spark, folder).collect():
        got.setdefault(r.query_id, {})[r.vec_id] = r.score
    hits = total = 0
    for q in range(0, len(ids)):
        if ids[q] % 20 == 0:
            s = v @ v[q]
            best = [i for i in np.lexsort((ids, -s)) if i != q][:20]
            hits += len(set(ids[best]) & got[ids[q]].keys())
            total += len(best)
            assert all(abs(got[ids[q]][i] - s[list(ids).index(i)]) < 1e-9 for i in list(got[ids[q]])[:2])
    assert hits / total >= 0.9
