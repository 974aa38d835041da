"""Watching a dependency: every distinct pair counts."""

from relshape.streaming import streams as S


def test_monitor_counts_all_partners(spark):
    rows = [(i, "hot", i % 500) for i in range(1500)] + [(1500 + i, f"k{i % 7}", None if i % 2 else i % 3) for i in range(70)] + [(1570, "none", None), (1571, None, 4)]
    events = spark.createDataFrame(rows, "id int, k string, v int")
    stream = S.replay(spark, S.chunks(events, 3, "id"), events.schema, 1)
    seen = S.drain(S.fd_monitor(stream, "k", "v"), "update")
    want = {k: len({v for _, x, v in rows if x == k and v is not None}) for _, k, _ in rows}
    got = {}
    for r in seen.collect():
        got[r.lhs] = max(got.get(r.lhs, 0), r["values"])
    assert got == want and got["hot"] == 500
    total = S.running_strength(seen).first()
    assert (total.uniq, total.pairs) == (len(want), sum(want.values()))
    assert abs(total.strength - len(want) / sum(want.values())) < 1e-6
