"""Matching, schema and loading: the worked example, invariants, workloads."""

import pytest
from pyspark.sql import functions as F

from relshape import measures, workloads
from relshape.baselines import inlining, structural, ternary
from relshape.engine import synthesize
from relshape.operators.clusters import domain_clusters
from relshape.operators.load import content, load, reconstruct, write
from relshape.operators.matching import attr_matrix, match_entities, parent_join
from relshape.operators.profile import encoded, group_cardinality
from relshape.plans.schema import Relation, Role, Schema, build_schema
from relshape.plans.views import record_view, register

from .test_plans import JOURNAL_TREE


def test_worked_matrix(spark):
    coded = encoded(workloads.journal(spark))
    assert parent_join(coded, "authEmail", "revEmail").count() == 3
    one, two = frozenset(["authEmail", "authName", "authIName", "authINum"]), frozenset(["revEmail", "revName", "revIName", "revINum"])
    for method in ("counts", "join"):
        (hits,) = attr_matrix(coded, [("authEmail", "revEmail", one, two)], method)
        assert hits == {("authEmail", "revEmail"): 3, ("authName", "revName"): 3, ("authIName", "revIName"): 3, ("authINum", "revINum"): 3}


def design(df, tree, **options):
    coded = encoded(df)
    found = match_entities(df, tree)
    return found, build_schema(tree, found, lambda g: group_cardinality(coded, g), **options)


def test_worked_schema(spark):
    df = workloads.journal(spark)
    found, schema = design(df, JOURNAL_TREE)
    assert {frozenset((m.pair.one.name, m.pair.two.name)) for m in found if not m.verdict} >= {frozenset(("authEmail", "revEmail")), frozenset(("authIName+authINum", "revIName+revINum"))}
    rel = load(df, schema)
    counts = {n: r.count() for n, r in rel.items()}
    assert sorted(counts.values()) == [3, 3, 3] and counts["root"] == 3
    person = next(r for r in schema.relations.values() if "authEmail" in r.attributes)
    place = next(r for r in schema.relations.values() if "authINum" in r.attributes)
    assert list(person.keys.values()) == [place.name] and sorted(schema.relations["root"].keys.values()) == [person.name] * 2
    back = reconstruct(rel, schema, df.columns).select(*df.columns)
    assert back.exceptAll(df).count() == 0 and df.exceptAll(back).count() == 0
    assert [r.id for r in rel[person.name].orderBy("id").collect()] == [1, 2, 3]
    assert "REFERENCES" in schema.ddl(dict(df.dtypes)) and person.name in schema.explain()


def test_larger_journal_from_values_alone(spark):
    df = spark.createDataFrame(workloads.journal_rows(), workloads.JOURNAL_COLUMNS)
    y = synthesize(df)
    matched = {frozenset((m.pair.one.name, m.pair.two.name)) for m in y.matches if not m.verdict}
    assert any("authEmail" in "".join(p) and "revEmail" in "".join(p) for p in matched)
    back = y.rebuild(y.load()).select(*df.columns)
    assert back.exceptAll(df).count() == 0 and df.exceptAll(back).count() == 0


def test_names_order_and_nesting_do_not_matter(spark):
    df = spark.createDataFrame(workloads.journal_rows(200), workloads.JOURNAL_COLUMNS)
    other = df.select(*[F.col(c).alias("z" + c) for c in reversed(df.columns)]).orderBy(F.rand(1))
    shape = lambda y: sorted(sorted(a.removeprefix("z") for u in us for a in u) for us in y.tree.groups.values())
    assert shape(synthesize(df)) == shape(synthesize(other))


@pytest.fixture(scope="module")
def reposts(spark):
    f = workloads.flat(spark, "/root/testdata/sf0.01", "reposts").cache()
    return f, synthesize(f)


def test_reposts_gold(reposts):
    f, y = reposts
    report = measures.entity_match_report("reposts", y.matches)
    assert (report["found"], report["missing"], report["meaningful"]) == (3, 0, 1.0) and report["unexpected"] == 2
    pairs = measures.attribute_match_report("reposts", y.matches, y.tree)
    assert pairs["incorrect"] == 0 and pairs["pairs"] == 28
    assert {n: r.cause for n, r in y.schema.relations.items()} == {"root": "root", "event_id": "match", "u_id": "match", "pl_id": "match"}


def test_reposts_lossless_and_views(spark, reposts, tmp_path):
    f, y = reposts
    rel = y.load(keys=False)
    back = y.rebuild(rel).select(*f.columns)
    assert back.exceptAll(f.distinct()).count() == 0 and f.distinct().exceptAll(back).count() == 0
    view = record_view(rel, y.schema, ["u_name", "o_re_seg"])
    assert view.count() == 10000 and view.where("o_re_seg IS NOT NULL").count() == f.where("o_re_seg IS NOT NULL").count()
    plan = record_view(rel, y.schema, ["event_id"])._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") < y.rebuild(rel)._jdf.queryExecution().optimizedPlan().toString().count("Join")
    assert "x_records" in register(rel, y.schema, "x_")
    write(rel, str(tmp_path))
    assert spark.read.parquet(f"{tmp_path}/pl_id.parquet").count() == 25


def test_no_join_meets_null_keys(reposts):
    """Nine in ten records have no original: their empty keys are spread, not joined in one place."""
    f, y = reposts
    (root,) = [df for n, df in y.load().items() if n == "root"]
    plan = root._jdf.queryExecution().optimizedPlan().toString()
    assert "Join LeftOuter" in plan and "coalesce" in plan
    keyed = y.load(keys=True)
    assert dict(keyed["root"].dtypes)["_key"] == "binary" and keyed["root"].where("length(_key) <> 16").count() == 0


def test_ids_repeat(reposts):
    f, y = reposts
    one, two = ([tuple(r) for r in y.load()["u_id"].orderBy("id").limit(50).collect()] for _ in range(2))
    assert one == two


def test_counts_equal_the_join(reposts):
    f, _ = reposts
    coded = encoded(f.limit(800))
    case = [("u_id", "o_u_id", frozenset(["u_id", "u_name", "pl_id"]), frozenset(["o_u_id", "o_u_name", "o_pl_id"]))]
    for null_equal in (False, True):
        assert attr_matrix(coded, case, "counts", null_equal) == attr_matrix(coded, case, "join", null_equal)


def test_nested_matches_and_clusters_save_counting(spark, reposts):
    """Implied pairs and attributes of other domains are not counted, and the matches stay the same."""
    from relshape.operators.matching import cells

    f, y = reposts
    clusters = domain_clusters(f)
    shape = lambda ms: sorted((m.pair.one.name, m.pair.two.name, sorted(m.mapping.items())) for m in ms if not m.verdict)
    every = match_entities(f, y.tree, nested="off")
    fewer = match_entities(f, y.tree)
    fewest = match_entities(f, y.tree, clusters=clusters)
    assert shape(every) == shape(fewer) == shape(fewest) == shape(y.matches)
    assert cells(fewest, clusters) < cells(fewer) / 3 and cells(fewer) < cells(every)
    assert sum(m.redundant for m in fewer) == 2 and all(not m.counted for m in fewer if m.redundant)
    coded = encoded(f.limit(800))
    case = [("u_id", "o_u_id", frozenset(["u_id", "u_name", "pl_id"]), frozenset(["o_u_id", "o_u_name", "o_pl_id"]))]
    assert attr_matrix(coded, case, "counts", clusters=clusters) == attr_matrix(coded, case, "join", clusters=clusters)
    assert attr_matrix(coded, case, clusters={c: i for i, c in enumerate(coded.columns)}) == [{}]


def test_baselines(spark):
    n = workloads.nested_reposts(spark, "/root/testdata/sf0.001")
    relations = inlining.shared(n.schema)
    assert set(relations) == {"record", "user", "place"} and set(inlining.hybrid(n.schema)) == {"record"}
    assert inlining.merged_roles(relations) == [("user", "original.user"), ("user.place", "original.user.place")]
    assert inlining.merged_roles(inlining.shared(workloads.flat(spark, "/root/testdata/sf0.001", "shipments").schema, flat=True)) == []
    docs = workloads.order_docs(spark, "/root/testdata/sf0.001")
    rows = ternary.encode(docs, "o_orderkey")
    assert rows["num"].where("key = 'lines[0].quantity'").count() > 0 and set(inlining.shared(docs.schema)) == {"record", "lines"}
    assert structural.mirror(n)["record.original"].count() == n.where("original IS NOT NULL").count()
    small = spark.createDataFrame([(1, "ab", True, None), (2, None, False, 2.5)], "d int, t string, b boolean, x double")
    back = ternary.decode(ternary.encode(small, "d"), {"t": "text", "b": "bool", "x": "num"}).orderBy("doc").collect()
    assert [(r.t, r.b, r.x) for r in back] == [("ab", True, None), (None, False, 2.5)]


def test_sizes(spark):
    df = spark.createDataFrame([(1, "ab", True, 1.0), (2, None, None, None)], "i int, t string, b boolean, x double")
    assert measures.tuple_bytes(df) == 2 * 22 + 4 + 2 + 1 + 8 + 4


def test_few_values_among_many_stay_together():
    """A small set inside of a large one is not lost because the large one's sketch is cut off."""
    from relshape.operators.clusters import containment

    large = sorted(hash((i, "x")) for i in range(5000))
    few = sorted(large[::250])
    assert containment(few, 20, large[:256], 5000) > 0 and containment(large[:256], 5000, few, 20) > 0
    apart = sorted(hash((i, "y")) for i in range(5000))
    assert containment(apart[:256], 5000, large[:256], 5000) == 0 and containment(few, 20, sorted(apart[:30]), 30) == 0


def test_clusters(spark):
    found = domain_clusters(workloads.journal(spark))
    assert found["authEmail"] == found["revEmail"] != found["authINum"] == found["revINum"]


def test_matching_takes_apart_one_row_for_each_combination(spark, monkeypatch):
    """every record gave a row for each parent and attribute, and every case joined them again."""
    from relshape.operators import matching

    monkeypatch.setattr(matching, "HELD_PAIRS", 7)
    rows = [(i % 4, f"n{i % 4}", (i * 7) % 5 or None, f"n{(i * 7) % 5}", i % 2) for i in range(400)]
    coded = encoded(spark.createDataFrame(rows, "a int, an string, b int, bn string, z int"))
    one, two = frozenset({"a", "an", "z"}), frozenset({"b", "bn", "z"})
    case = [("a", "b", one, two), ("an", "bn", one, two), ("a", "a", one, one), ("b", "a", two, one)]
    assert attr_matrix(coded, case) == attr_matrix(coded, case, "join")
    plan = matching.value_counts(coded, [("a", "an"), ("a", "z"), ("an", "a"), ("an", "z")])._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Generate explode") == 1 and "Aggregate [a#" in plan[plan.index("Generate explode") :]


def test_products_are_exact_beyond_64_bits():
    import numpy as np
    import pyarrow as pa

    from relshape.operators.matching import _products

    batch = pa.RecordBatch.from_arrays([pa.array([[0, 1], [1, 0], [0]], pa.list_(pa.int32())), pa.array([[10**10, 10**10 + 1], [3, 2], [5]], pa.list_(pa.int64()))], ["i", "c"])
    found = [dict(zip(*b.to_pydict().values(), strict=True)) for b in _products(np.array([[0, 1]]), 2)([batch])]
    assert found == [{1: 10**10 * (10**10 + 1) + 6}]


def test_attribute_matches_need_no_schema(spark, sf, monkeypatch):
    from relshape import engine, queries

    monkeypatch.setattr(queries, "_shared", {})
    monkeypatch.setattr(engine, "build_schema", None)
    assert queries.QUERIES["attribute_matches_reviews"](spark, sf).count() > 0


def _chain(depth):
    """Records whose root refers to a1, a1 to a2, and so on."""
    names = [f"a{i}" for i in range(1, depth + 1)]
    top = None
    for i in reversed(range(depth)):
        top = Role(names[i], {names[i]: names[i], f"{names[i]}_v": f"{names[i]}_v"}, {f"{names[i + 1]}_key": top} if top else {})
    relations = {"root": Relation("root", ("no",), ["no"], {"a1_key": "a1"})}
    relations |= {n: Relation(n, (n,), [n, f"{n}_v"], {f"{names[i + 1]}_key": names[i + 1]} if i + 1 < depth else {}) for i, n in enumerate(names)}
    return Schema(relations, Role("root", {"no": "no"}, {"a1_key": top}), [], [], [])


def test_keys_name_each_text_once(spark):
    schema = _chain(6)
    rows = [(i, *[x for d in range(6) for x in (i >> d, float(i >> d))]) for i in range(64)]
    df = spark.createDataFrame(rows, "no long, " + ", ".join(f"a{d} long, a{d}_v double" for d in range(1, 7)))
    plan = content(df, schema)["root"]._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("sha2(") < 64
    rel = load(df, schema)
    assert {n: r.count() for n, r in rel.items()} == {"root": 64, "a1": 64, "a2": 32, "a3": 16, "a4": 8, "a5": 4, "a6": 2}
    back = reconstruct(rel, schema, df.columns).select(*df.columns)
    assert back.exceptAll(df).count() == 0 and df.exceptAll(back).count() == 0


def test_negative_zero_and_empty_roles_keep_their_references(spark):
    schema = _chain(2)
    df = spark.createDataFrame([(1, 1, -0.0, None, None), (2, 1, 0.0, None, None), (3, None, None, None, None), (4, None, None, 5, 2.0)], "no long, a1 long, a1_v double, a2 long, a2_v double")
    rel = load(df, schema)
    assert {n: r.count() for n, r in rel.items()} == {"root": 4, "a1": 3, "a2": 1}
    assert {str(r.a1_v) for r in rel["a1"].collect()} == {"-0.0", "0.0", "None"}
    back = {r.no: (r.a1, str(r.a1_v), r.a2, r.a2_v) for r in reconstruct(rel, schema, df.columns).collect()}
    assert back == {1: (1, "-0.0", None, None), 2: (1, "0.0", None, None), 3: (None, "None", None, None), 4: (None, "None", 5, 2.0)}


def test_counts_of_the_same_values_meet_across_batches(monkeypatch):
    """sorted counts come together in lists without an aggregate that collects them; a group goes on in the next batch."""
    import pyarrow as pa

    from relshape.operators import matching

    monkeypatch.setattr(matching, "GROUPED_ROWS", 2)
    rows = [(0, 1, 1, 5), (0, 1, 1, 6), (0, 1, 1, 7), (0, 1, 2, 5), (0, 2, 2, 5), (1, 2, 2, 6), (1, 2, 2, 8)]
    batches = [pa.RecordBatch.from_pylist([{"domain": d, "v": v, "x": x, "i": i, "c": 10 * i} for d, v, x, i in rows[at : at + 1]]) for at in range(len(rows))]
    lists = lambda alone: [r for b in matching._together(batches, alone) for r in b.to_pydict()["i"]]
    assert lists(True) == [[5, 6, 7], [5], [5], [6, 8]]
    assert lists(False) == [[5, 6, 7], [6, 8]]


def test_size_reports_read_written_tables_in_one_job_each(spark, sf, monkeypatch):
    """F8: nested records were joined from the tables anew for each size."""
    from relshape import measures, queries, workloads

    written = queries.flat(spark, sf, "reposts")
    monkeypatch.setattr(workloads, "flat", lambda *_: pytest.fail("joined anew"))
    assert queries.nested(spark, sf, "reposts").count() == written.count()
    parts = [written.select("event_id", "u_name"), written.select("u_seg"), written.select("ts").limit(3)]
    assert measures.total_bytes(parts, extra=8) == sum(measures.tuple_bytes(p, extra=8) for p in parts)
