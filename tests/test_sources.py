"""Flattening, conflicting types, JSON text."""

from relshape.sources.flatten import expand_json, flatten, split_conflicts, with_record_id


def test_flatten(spark):
    df = spark.sql("SELECT 1 AS id, named_struct('b', named_struct('c', 'x'), 'd', 2) AS a, 'clash' AS a_d, array(named_struct('k', 1, 'm', map('p', 'q'))) AS list, array('u', 'v') AS words, map('y', 5) AS m")
    got = flatten(df, keys=["id"])
    assert got.root.columns == ["id", "a_b_c", "a_d", "a_d_2"] and got.paths["a_b_c"] == "a.b.c"
    assert set(got.children) == {"list", "words", "m"} and set(got.children["list"].children) == {"m"}
    assert [tuple(r) for r in got.children["words"].root.collect()] == [("1", 0, "u"), ("1", 1, "v")]
    assert [tuple(r) for r in got.children["m"].root.collect()] == [("1", "y", 5)]
    assert flatten(df, max_iterations=1).children == {} and "list" in flatten(df, arrays="opaque").root.columns
    assert len(list(got.all())) == 5


def test_record_ids_depend_on_content(spark):
    df = spark.createDataFrame([(1, "a"), (1, "a"), (2, "b")], "x int, y string")
    assert with_record_id(df).select("_rid").distinct().count() == 2
    assert with_record_id(df, ["x"]).first()._rid == "1"


def test_conflicting_types(spark):
    df = spark.createDataFrame([('{"k": 1}',), ('{"k": "x"}',), ('{"k": true}',), ("{}",), ("not json",), (None,)], "j string")
    rows = [tuple(r)[1:] for r in split_conflicts(df, "j", ["k"]).collect()]
    assert rows == [(1.0, None, None), (None, None, "x"), (None, True, None), (None, None, None), (None, None, None), (None, None, None)]
    assert [r[1] for r in split_conflicts(df, "j", ["k"], "string").collect()] == ["1", "x", "true", None, None, None]


def test_expand_json(spark):
    r = expand_json(spark.createDataFrame([(1, '{"k": 7}'), (2, "bad")], "i int, p string"), "p", "k long").orderBy("i").collect()
    assert [x.p_k for x in r] == [7, None]
