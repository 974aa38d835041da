"""PII, sharding and decontamination against plain Python."""

import hashlib
import re
import zlib
from collections import Counter

from pyspark.sql import functions as F

from relshape.llm.decontam import Index, benchmark_windows, decontaminate, keyed, op8_decontamination, words
from relshape.llm.pii import find_spans, op3_pii, redact
from relshape.llm.shard import assign_shards, op5_sharding

from .conftest import tables

PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
AWKWARD = [
    (1, None),
    (2, ""),
    (3, "a@b.c_d@e.f x@y aaa@bbb@c.d.e, 1.2.3.4 256.1.1.1 001.02.3.255 1.2.3.4.5.6.7.8 é4111 1111 1111 1111ü"),
    (4, "4111-1111-1111-1112 4111 1111 1111 1111 5 +1 (456) 555-2186 +12 ((((( +3 4 +49.30.1234567 12345678901234567890"),
    (5, "write to x@y.example.com iban DE89 3704 0044 0532 0130 00 and 078-05-1120, " + "then much else, " * 5 + "ssn 123-45-6789"),
    (6, "9" * 30000 + " " + "a" * 50000 + " " + "1." * 3000 + "b@" * 2000 + " +1" + "(" * 30000),
    (7, "𝔘𝔘 né@mail.example.org 😀 +33 1 23 45 67 89"),
    (3, "a@b.c_d@e.f"),
    (None, "z@z.zz"),
]


def luhn(d):
    total = 0
    for i, c in enumerate(reversed(d)):
        n = int(c) * (1 + i % 2)
        total += n - 9 if n > 9 else n
    return total % 10 == 0


def spans_of(text):
    out = []
    for rank, (kind, p) in enumerate(PATTERNS.items()):
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": kind == "ip" and all(int(x) <= 255 for x in m[0].split(".")), "card": 12 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]
            if ok:
                out.append((m.start(), rank, kind, m.end()))
    return sorted(out)


def check_pii(rows, texts):
    for r, text in zip(rows, texts, strict=True):
        spans = spans_of(text)
        n = Counter(s[2] for s in spans)
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(n[k] for k in PATTERNS), text[:200]
        assert r.base_sha256 == hashlib.sha256(",".join(f"{k}:{s}:{e}" for s, _, k, e in spans).encode()).hexdigest()


def test_pii_equals_python(spark, sf):
    got = {r.doc_id: r for r in op3_pii(spark, sf).collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    check_pii([got[d.doc_id] for d in docs], [d.text for d in docs])


def test_pii_awkward_rows(spark, tmp_path):
    folder = tables(spark, tmp_path, documents=spark.createDataFrame(AWKWARD, "doc_id long, text string"))
    key = lambda r: (r.doc_id is None, r.doc_id or 0, r.base_sha256)
    got = sorted(op3_pii(spark, folder).collect(), key=key)
    assert len(got) == len(AWKWARD)
    by = {(r.doc_id, r.base_sha256): r for r in got}
    for i, text in AWKWARD:
        want = spans_of(text)
        digest = hashlib.sha256(",".join(f"{k}:{s}:{e}" for s, _, k, e in want).encode()).hexdigest()
        assert (i, digest) in by, (i, (text or "")[:80])
    five = next(r for r in got if r.doc_id == 5)
    assert "iban:" in five.spans and "ssn:" in five.spans and five.spans.count("ssn") == 1
    assert op3_pii(spark, tables(spark, tmp_path / "none", documents=spark.createDataFrame([], "doc_id long, text string"))).count() == 0


def test_redact(spark):
    df = spark.createDataFrame([(1, "é x@y.zz, 1.2.3.4!", 5), (2, None, 6), (3, "clean", 7)], "doc_id long, text string, kind int")
    got = redact(find_spans(df)).orderBy("doc_id").collect()
    assert [r.text for r in got] == ["é <email>, <ip>!", None, "clean"] and got[0].kind == 5


def test_long_texts_with_many_spans(spark):
    """Two megabytes with 10^5 spans and more: positions, context and redacted text hold, in a time that grows with the text."""
    import time

    line = "call +49 30 1234567, é 10.0.0.1; me@x.example 😀 "
    text = line * 44_000
    df = spark.createDataFrame([(1, text), (2, line * 100)], "doc_id long, text string")
    spark.range(1).count()
    start = time.time()
    got = {r.doc_id: r for r in redact(find_spans(df)).collect()}
    assert time.time() - start < 20
    for i, whole in ((1, text), (2, line * 100)):
        assert [(s.start, s.rank, s.kind, s.end) for s in got[i].pii_spans] == spans_of(whole)
        assert got[i].text == whole.replace("+49 30 1234567", "<phone>").replace("10.0.0.1", "<ip>").replace("me@x.example", "<email>")
        assert {round(s.score, 6) for s in got[i].pii_spans if s.kind == "phone"} == {0.9} and len(text) > 2_000_000


def test_overlapping_spans_make_one_hole(spark):
    span = "array<struct<start:int,rank:int,kind:string,end:int,score:double>>"
    df = spark.sql(f"SELECT 1 AS doc_id, '0123456789' AS text, from_json('[{{\"start\":1,\"kind\":\"a\",\"end\":6}},{{\"start\":2,\"kind\":\"b\",\"end\":3}},{{\"start\":4,\"kind\":\"c\",\"end\":8}},{{\"start\":8,\"kind\":\"d\",\"end\":10}}]', '{span}') AS pii_spans")
    assert redact(df).first().text == "0<a><d>"


def test_account_numbers_before_other_capitals(spark):
    de, gb, no = "DE89 3704 0044 0532 0130 00", "GB82WEST12345698765432", "NO93 8601 1117 947"
    other = next(f"ZZ{c:02d} ABCD 1234 5678 9012" for c in range(2, 99) if int("".join(str(int(x, 36)) for x in f"ABCD123456789012ZZ{c:02d}")) % 97 == 1)
    cases = [
        (f"é IBAN {de} BIC COBADEFF", [de]),
        (f"{gb} EUR 12", [gb]),
        (f"{gb} EUR 12 and {no} NOK", [gb, no]),
        (f"{de} {gb} {no} SWIFT A1", [de, gb, no]),
        (f"AB12 CD34 EF56 {de} Bank", [de]),
        (f"to {other} BY MAIL", [other]),
        (f"{de}X {gb}x {no[:-1]} A", []),
        ("DE88 3704 0044 0532 0130 00 BIC COBADEFF", []),
        ("AB12 " * 3000, None),
    ]
    df = spark.createDataFrame([(i, t) for i, (t, _) in enumerate(cases)], "doc_id long, text string")
    for r in find_spans(df).collect():
        text, want = cases[r.doc_id]
        if want is not None:
            assert [text[s.start : s.end] for s in r.pii_spans if s.kind == "iban"] == want, text
    clean = {r.doc_id: r.text for r in redact(find_spans(df)).collect()}
    assert clean[0] == "é IBAN <iban> BIC COBADEFF" and clean[3] == "<iban> <iban> <iban> SWIFT A1"


def jump(key, n):
    b, j = -1, 0
    while j < n:
        b, key = j, (key * 2862933555777941757 + 1) % 2**64
        j = int((b + 1) * (2**31 / ((key >> 33) + 1)))
    return b


def test_shards(spark, sf, tmp_path):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = op5_sharding(spark, sf).collect()
    assert len(rows) == len(docs)
    for r in rows:
        raw = (docs[r.doc_id] or "").encode()
        assert (r.size, r.text_crc32, r.shard, r.grown_shard) == (len(raw) + 1, zlib.crc32(raw), jump(r.doc_id, 8), jump(r.doc_id, 9))
        assert r.grown_shard in (r.shard, 8)
    for s in range(8):
        assert sorted(r.slot for r in rows if r.shard == s) == list(range(sum(r.shard == s for r in rows)))
    odd = [(None, "a"), (None, None), (-5, "x"), (2**62, ""), (7, "t"), (7, "t")]
    got = assign_shards(spark.createDataFrame(odd, "doc_id long, text string").withColumn("shard_note", F.lit(1)), 3, 4).collect()
    assert len(got) == 6 and sorted((r.shard, r.slot) for r in got) == sorted((s, i) for s in range(3) for i in range(sum(r.shard == s for r in got)))
    assert {r.shard for r in got if r.doc_id == -5} == {jump(2**64 - 5, 3)}


WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def tokens(text):
    return WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))


def contamination(text, windows):
    w = tokens(text)
    hit, items = set(), set()
    for n in {len(k) for k in windows}:
        for s in range(len(w) - n + 1):
            if found := windows.get(tuple(w[s : s + n])):
                hit.update(range(s, s + n))
                items |= found
    return len(w), len(hit), len(items), hashlib.sha256(",".join(sorted(items)).encode()).hexdigest(), bool(hit)


def windows_of(items):
    out = {}
    for i, text in items:
        w = tokens(text)
        for s in range(max(1, len(w) - 9)) if w else ():
            out.setdefault(tuple(w[s : s + 10]), set()).add(str(i))
    return out


def test_decontamination_equals_python(spark, sf):
    windows = windows_of([tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()])
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = op8_decontamination(spark, sf).collect()
    assert len(rows) == len(docs) and any(r.contaminated for r in rows)
    for r in rows:
        assert (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) == contamination(docs[r.doc_id], windows) and r.n_near >= r.n_items


def test_decontamination_awkward_rows(spark, tmp_path):
    ten = "the a the b the a the b the c"
    bench = [(10, ten + " d"), (2, "Solo"), (3, ""), (4, None), (5, "É é, two"), (6, ten), (7, "aa aa aa aa aa aa aa aa aa aa aa")]
    docs = [(1, None), (2, ""), (3, "x solo y SOLO"), (4, ten), (4, ten), (4, "other solo"), (None, ten + " d e"), (6, "É é TWO É é two"), (7, "aa " * 25), (8, "the a the b the a the b the a the b the c d")]
    folder = tables(
        spark, tmp_path, documents=spark.createDataFrame(docs, "doc_id long, text string").withColumn("terms", F.lit("x")), benchmark=spark.createDataFrame(bench, "item_id long, text string")
    )
    got = Counter((r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in op8_decontamination(spark, folder).collect())
    assert got == Counter((i, *contamination(t, windows_of(bench))) for i, t in docs)
    none = tables(spark, tmp_path / "none", documents=spark.createDataFrame(docs, "doc_id long, text string"), benchmark=spark.createDataFrame([], "item_id long, text string"))
    assert not any(r.contaminated for r in op8_decontamination(spark, none).collect())


def test_proximity(spark):
    docs = keyed(spark.createDataFrame([(1, "rare x y z seldom"), (2, "rare seldom"), (3, "rare " + "x " * 9 + "seldom")], "doc_id long, text string")).select("_key", words().alias("_w"))
    windows = benchmark_windows(spark.createDataFrame([(1, "rare x seldom")], "item_id long, text string"))
    assert {r._key.id for r in Index(docs, windows, distance=2).near().collect()} == {1, 2}


def test_proximity_equals_python(spark):
    """Both terms in their lists, shifted by their offsets, at most the distance apart."""
    import random

    rng = random.Random(6)
    text = lambda n: " ".join(rng.choice("abcdefghij") * rng.randint(1, 2) for _ in range(n))
    bench = [(i, text(rng.randint(1, 14))) for i in range(12)]
    docs = [(i, text(rng.randint(0, 60))) for i in range(40)]
    df = Counter(w for _, t in docs for w in tokens(t))
    want = {}
    for key, items in windows_of(bench).items():
        if not all(df[w] for w in key):
            continue
        two = sorted((df[w], o, w) for o, w in enumerate(key))[:2]
        for i, t in docs:
            at = {w: [p for p, x in enumerate(tokens(t)) if x == w] for _, _, w in two}
            starts = [[p - o for p in at[w]] for _, o, w in two]
            if starts[0] and (len(two) == 1 or any(abs(x - y) <= 3 for x in starts[0] for y in starts[1])):
                want.setdefault(i, set()).update(items)
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    for most in (200_000, 3):  # broadcast at once, and in blocks
        found = decontaminate(frame, spark.createDataFrame(bench, "item_id long, text string"), distance=3, broadcast_terms=most).collect()
        assert {r._key.id: r.n_near for r in found if r.n_near} == {i: len(x) for i, x in want.items()}
        windows = windows_of(bench)
        exact = {i: contamination(t, windows)[1:3] for i, t in docs}
        assert {r._key.id: (r.n_hit, r.n_items) for r in found if r.n_hit} == {i: x for i, x in exact.items() if x[0]}
