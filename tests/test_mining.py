"""Profiles, strengths, the dependency conditions, and samples."""

import random
from itertools import permutations

import pytest

from relshape.operators.profile import encoded, profile_attributes
from relshape.operators.sampling import ValueSample, agreement
from relshape.operators.softfd import Edge, _hash_numbers, accepted, collect_profile, mine, mine_pairs, strength_table, written_numbers


def brute(rows, columns, nulls="value"):
    """(lhs, rhs): uniq, pairs, m, densities, by plain Python."""
    out = {}
    for a, b in permutations(range(len(columns)), 2):
        used = [r for r in rows if nulls == "value" or r[a] is not None]
        counts = {}
        for r in rows:
            counts[r[b]] = counts.get(r[b], 0) + 1
        mode = min(counts, key=lambda v: (-counts[v], v is None, str(v)))
        pairs = {(r[a], r[b]) for r in used}
        out[columns[a], columns[b]] = (len({r[a] for r in used}), len(pairs), sum(p[1] == mode for p in pairs), sum(r[a] is not None for r in rows) / len(rows), sum(r[b] is not None for r in rows) / len(rows))
    return out


@pytest.mark.parametrize("nulls", ["value", "skip_lhs"])
def test_counts_equal_brute_force(spark, nulls):
    rng = random.Random(2)
    rows = [(i // 2 if i % 9 else None, rng.choice("abc"), rng.choice([1.0, 2.0, None]), i % 5, str(i % 5) if i % 4 else None) for i in range(120)]
    names = ["k", "s", "x", "m", "t"]
    df = spark.createDataFrame(rows, "k long, s string, x double, m int, t string")
    _, edges = mine(df, nulls=nulls, prune=False)
    assert {(e.lhs, e.rhs): (e.uniq, e.pairs, e.m, e.density_l, e.density_r) for e in edges} == brute(rows, names, nulls)


def test_pruned_and_prefiltered_accept_the_same(spark, sf):
    from relshape.workloads import flat

    f = flat(spark, sf, "reposts")
    sets = [{(e.lhs, e.rhs) for e in accepted(mine(f, **o)[1])} for o in ({"prune": False}, {}, {"prefilter": "hll"})]
    assert sets[0] == sets[1] == sets[2] and sets[0]


def test_rows_rule_out_only_what_is_false(spark, monkeypatch):
    from relshape.operators import softfd

    monkeypatch.setattr(softfd, "FALSIFYING_ROWS", 60)
    rng = random.Random(1)
    rows = [(i % 50, (i % 50) // 5, rng.randrange(9), i) for i in range(1000)]
    df = spark.createDataFrame(rows, "a int, b int, c int, d int")
    want = {(e.lhs, e.rhs) for e in accepted(mine(df, prune=False)[1])}
    assert {(e.lhs, e.rhs) for e in accepted(mine(df)[1])} == want == {("a", "b"), ("d", "a"), ("d", "b"), ("d", "c")}


@pytest.mark.parametrize("options", [{}, {"prefilter": "hll"}])
def test_pruning_leaves_out_the_null_left_side(spark, monkeypatch, options):
    """With skip_lhs, neither the pairs of the NULL lhs nor the rhs values that only it has rule a dependency out."""
    from relshape.operators import softfd

    monkeypatch.setattr(softfd, "FALSIFYING_ROWS", 200)
    rows = []
    for i in range(2000):
        k = None if i % 10 == 0 else 9 if i % 6 == 1 else i % 11 % 10  # ten values and NULL; one value has a NULL rhs
        v = (i // 10) % 9 if k is None else None if k == 9 else k
        few = (i // 10) % 40 if k is None else (None if k >= 8 else k // 2)  # most values only where k is NULL
        rows.append((k, v, few, i % 7))
    schema = "k int, v int, few int, noise int"
    for nulls in ("value", "skip_lhs"):
        df = spark.createDataFrame(rows, schema)
        want = {(e.lhs, e.rhs) for e in accepted(mine(df, nulls=nulls, prune=False)[1])}
        assert {(e.lhs, e.rhs) for e in accepted(mine(df, nulls=nulls, **options)[1])} == want
    assert {("k", "v"), ("k", "few")} <= want


def edges_of(spark, rows, schema, **options):
    return {(e.lhs, e.rhs): e for e in mine(spark.createDataFrame(rows, schema), prune=False, **options)[1]}


def test_code_and_flag(spark):
    """Discounting the modal value: code to flag holds, flag to code does not, whether NULL counts or not."""
    rows = [("A", 1), ("B", 1), ("C", 1), (None, None)] + [(None, None)] * 0
    e = edges_of(spark, rows, "code string, flag int")
    assert e["flag", "code"].plain < 1 and e["code", "flag"].plain == 1
    many = rows + [(None, None)] * 57
    for nulls in ("value", "skip_lhs"):
        e = edges_of(spark, many, "code string, flag int", nulls=nulls)
        assert not e["code", "flag"].verdict(0.99, "discounted") and e["flag", "code"].verdict(0.99, "discounted")


def test_conditions(spark):
    assert Edge("a", "b", 5, 5, 5, 1, 1).verdict(0.99, "discounted") == "zero denominator"
    e = edges_of(spark, [(i, 1) for i in range(10)], "a int, b int")
    assert not e  # a constant takes no part
    e = edges_of(spark, [(i, i % 3 if i else None) for i in range(10)], "a int, b int")
    assert not e["a", "b"].verdict(0.99, "discounted")
    sparse = edges_of(spark, [(i if i < 5 else None, i % 3) for i in range(30)], "a int, b int")
    assert sparse["a", "b"].verdict(0.2, "plain") in ("sparse", "weak") and sparse["a", "b"].density_l < sparse["a", "b"].density_r
    soft = edges_of(spark, [(i, i % 7) for i in range(300)] + [(0, 5)], "a int, b int")
    assert not soft["a", "b"].verdict(0.99, "discounted") and soft["a", "b"].verdict(1.0, "discounted") == "weak"
    assert Edge("a", "b", 9, 9, 0, 1, 1).verdict(1.0, "plain", True) == ""


def test_skew_is_discounted(spark):
    rows = [(i // 3, "Y" if i % 61 == 0 else "N") for i in range(1200)]
    e = edges_of(spark, rows, "k int, hold string")["k", "hold"]
    assert e.plain > 0.9 and e.discounted < 0.5


def test_profile(spark):
    rows = {r["attr"]: r for r in profile_attributes(spark.createDataFrame([(1, "x"), (1, None), (2, "y"), (3, None)], "a int, b string")).collect()}
    assert (rows["a"]["mode"], rows["a"]["mode_count"], rows["a"]["distinct_values"]) == ("n1", 2, 3)
    assert rows["b"]["mode"] is None and rows["b"]["density"] == 0.5 and rows["b"]["distinct_values"] == 3
    tie = profile_attributes(spark.createDataFrame([("b",), ("a",), (None,)], "a string")).first()
    assert tie["mode"] == "sa"


def test_values_compare_across_types(spark):
    df = spark.sql("SELECT 3 AS i, 3.0D AS d, CAST(3.00 AS DECIMAL(9,2)) AS c, -0.0D AS z, 0 AS o, true AS b, 'x' AS s, DATE'2020-01-02' AS t, TIMESTAMP'2020-01-02 00:00:00' AS u, CAST('NaN' AS DOUBLE) AS n")
    r = encoded(df).first()
    assert r.i == r.d == r.c == "n3" and r.z == r.o == "n0" and r.t == r.u and r.b == "btrue" and r.n == "nNaN"


def test_samples_and_pairs(spark, sf):
    from relshape.workloads import flat

    f = flat(spark, sf, "reviews")
    truth = {(e.lhs, e.rhs) for e in accepted(mine(f)[1])}
    some = {(e.lhs, e.rhs) for e in accepted(mine(f, sample=ValueSample(0.5, key="buyer_id"))[1])}
    assert agreement(some, truth)["recall"] > 0.6
    rows = [(a, b, 10 * a + b) for a in range(5) for b in range(5)] * 3
    found = mine_pairs(spark.createDataFrame(rows, "a int, b int, c int").withColumnRenamed("c", "d").selectExpr("a", "b", "d % 7 AS d"))
    assert {(r.lhs1, r.lhs2, r.rhs) for r in found.collect()} == {("a", "b", "d"), ("d", "a", "b"), ("d", "b", "a")}  # 3a + b modulo 7
    assert strength_table(f.select("rvw_id", "rvw_name")).where("accepted").count() >= 1


def test_pairs_of_attributes_with_few_values(spark):
    rows = [(*[i % 50] * 20, x, y, (x + y) % 3) for i in range(600) for x, y in [(i // 50 % 2, i // 100 % 3)]]
    names = [*[f"n{i}" for i in range(20)], "x", "y", "z"]
    found = mine_pairs(spark.createDataFrame(rows, ", ".join(f"{n} int" for n in names)))
    assert ("x", "y", "z") in {(*sorted((r.lhs1, r.lhs2)), r.rhs) for r in found.collect()}


def test_empty_and_tiny(spark):
    df = spark.createDataFrame([], "a int, b string")
    assert mine(df)[1] == []
    assert mine(spark.createDataFrame([(1, "x")], "a int, b string"))[1] == []


def test_groups_count_what_pairs_count(spark, monkeypatch):
    """Grouping records by one attribute gives the counts of all pairs, also where rows of a value lie in many tasks and batches."""
    from relshape.operators import softfd

    monkeypatch.setattr(softfd, "GROUPED_ROWS", 40)
    monkeypatch.setattr(softfd, "RIGHT_SIDES", 2)
    rng = random.Random(3)
    rows = [(i % 300 if i % 7 else None, (i % 300) // 3 if i % 97 else None, rng.choice("ab"), rng.choice([None, None, 1.0]), i if i % 50 else 1) for i in range(1500)]
    f = spark.createDataFrame(rows, "k int, v int, s string, x double, near int").repartition(7)
    coded = encoded(f)
    profile, numbers = softfd.collect_profile(f, coded), softfd.hashed(coded)
    pairs = [(a, b) for i, a in enumerate(profile) for b in profile[:i]]
    want = softfd.pair_counts(numbers, pairs)
    for sent in (200_000, 0):
        monkeypatch.setattr(softfd, "SENT_VALUES", sent)
        got = softfd.grouped_counts(numbers, pairs, 0)  # at 0 nothing is ruled out
        assert got == {ab: {c: n[c] for c in ("pairs", "m_a", "m_b")} for ab, n in want.items()}
    few = softfd.grouped_counts(numbers, pairs, 0.9)
    assert set(few) < set(want) and all(few[ab]["pairs"] == want[ab]["pairs"] for ab in few)


def test_the_tree_needs_no_row_for_each_pair_and_no_later_phase(spark, sf, monkeypatch):
    """these queries counted pairs of attributes record by record, and waited for matches and relations that they do not show."""
    from relshape import engine, queries
    from relshape.operators import softfd

    def never(*_, **__):
        raise AssertionError("not needed")

    monkeypatch.setattr(queries, "_shared", {})
    for module, name in ((softfd, "pair_counts"), (engine, "match_entities"), (engine, "build_schema")):
        monkeypatch.setattr(module, name, never)
    assert queries.QUERIES["attribute_tree_reviews"](spark, sf).count() > 0


def test_some_groups_rule_out_only_what_all_groups_rule_out(spark, monkeypatch):
    """of large tables some whole groups rule pairs out before all are grouped; the counts of what is left are those of all records."""
    from relshape.operators import softfd

    monkeypatch.setattr(softfd, "FIRST_SHARE", 4)
    rng = random.Random(5)
    rows = [(i % 300 if i % 7 else None, (i % 300) // 3, rng.choice("ab"), rng.randrange(40), i if i % 50 else 1) for i in range(1500)]
    f = spark.createDataFrame(rows, "k int, v int, s string, x int, near int").repartition(5)
    coded = encoded(f)
    numbers = softfd.written_numbers(coded)
    profile = softfd.collect_profile(f, coded, numbers)
    pairs = [(a, b) for i, a in enumerate(profile) for b in profile[:i]]
    want = softfd.grouped_counts(numbers, pairs, 0.99)
    left = softfd._left_by_some_groups(numbers, pairs, 0.99)
    assert set(want) <= {(a.name, b.name) for a, b in left} and len(left) < len(pairs)
    monkeypatch.setattr(softfd, "FIRST_RECORDS", 0)
    assert softfd.grouped_counts(numbers, pairs, 0.99) == want


def test_values_are_counted_once_for_all_phases(spark, sf, monkeypatch):
    """profile, ties, domains and joined records read one table of counted values; wide stages are compiled."""
    from relshape import queries
    from relshape.operators import clusters, matching, softfd

    made = []
    count = softfd.written_counts
    never = lambda *_, **__: pytest.fail("values are counted again")
    monkeypatch.setattr(queries, "_shared", {})
    for module, name in ((clusters, "_values"), (matching, "parent_counts")):
        monkeypatch.setattr(module, name, never)
    monkeypatch.setattr("relshape.engine.written_counts", lambda n: made.append(n) or count(n))
    found = queries.matches(spark, sf, "shipments")
    assert len(made) == 1 and any(not m.verdict for m in found)
    assert spark.conf.get("spark.sql.codegen.hugeMethodLimit") == "8000"


def test_profile_of_numbers_equals_that_of_values(spark):
    """Ties of frequent values, of values that occur once, with NULL, and NULL alone; no value is shuffled as text for a profile."""
    rows = [(i, i // 2 % 3 if i < 6 else None, "ba"[i % 2], None, float(i % 4) if i else None, None if i < 5 else "x%d" % i, True) for i in range(10)]
    df = spark.createDataFrame(rows, "once long, tied int, two string, none string, x double, half string, same boolean")
    coded = encoded(df)
    found = {p.name: p for p in collect_profile(df, coded, written_numbers(coded))}
    assert list(found) == df.columns
    for r in profile_attributes(df, coded).collect():
        p = found[r["attr"]]
        assert (p.family, p.records, p.non_null, p.distinct, p.mode_count) == (r["family"], r["records"], r["non_null"], r["distinct_values"], r["mode_count"])
        assert p.mode == (None if r["mode"] is None else _hash_numbers(spark, [r["mode"]])[0])
