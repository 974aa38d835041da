"""Clusters of attributes with overlapping domains, from bottom-k sketches of their values."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import settle
from .profile import encoded, long_form


def bottom_k(coded: DataFrame, k: int = 256) -> DataFrame:
    """attr (number), sketch (sorted array of the k smallest value hashes), distinct_values."""
    return _least(_values(coded), k)


def _values(coded: DataFrame) -> DataFrame:
    """attr (number), h: each attribute's distinct values as numbers."""
    return long_form(coded).where("value is not null").select("attr", F.xxhash64("value").alias("h")).distinct()


def _least(values: DataFrame, k: int) -> DataFrame:
    sizes = values.groupBy("attr").agg(F.count("*").alias("distinct_values"))
    least = values.withColumn("r", F.row_number().over(Window.partitionBy("attr").orderBy("h"))).where(F.col("r") <= k)
    return least.groupBy("attr").agg(F.array_sort(F.collect_list("h")).alias("sketch")).join(sizes, "attr")


#: Values of the smaller set that must be seen before it counts as apart from the larger one.
ENOUGH = 16


def containment(a: list[int], na: int, b: list[int], nb: int) -> float:
    """Share of the smaller value set that lies in the larger one: exact where both sketches hold all values, else estimated from the
    hashes that both sketches cover; 1 where these are too few to tell, so that what may overlap stays together."""
    if not a or not b:
        return 0.0
    # Up to the largest hash of a sketch that is cut off, both lists are whole.
    cover = min([max(s) for s, n in ((a, na), (b, nb)) if n > len(s)], default=None)
    one, two = ({h for h in s if cover is None or h <= cover} for s in (a, b))
    small = one if na <= nb else two
    if cover is not None and len(small) < ENOUGH:
        return 1.0
    return len(one & two) / len(small)


def _members(values: DataFrame, columns: list[str], sets: dict[str, list[int]]) -> dict[tuple[str, str], int]:
    """How many values of each small set (at most a sketch of hashes each) every attribute holds."""
    names = list(sets)
    if not names:
        return {}
    looked = values.sparkSession.createDataFrame([(i, h) for i, a in enumerate(names) for h in sets[a]], "small int, h long")
    rows = values.join(F.broadcast(looked), "h").groupBy("attr", "small").agg(F.count("*").alias("n"))
    return {(names[r["small"]], columns[r["attr"]]): r["n"] for r in rows.collect()}


def domain_clusters(flat: DataFrame, min_overlap: float = 1 / 256, k: int = 256, coded: DataFrame | None = None, values: DataFrame | None = None) -> dict[str, int]:
    """Cluster number of each attribute: attributes are tied where one's values lie in the other's to at least ``min_overlap``.

    ``values`` are the distinct values as numbers (attr, h), where they are written already."""
    coded = encoded(flat) if coded is None else coded
    # Written once: their number, the least of them and the look-up all read them.
    values = settle(_values(coded), "values") if values is None else values
    rows = {coded.columns[r["attr"]]: (r["sketch"], r["distinct_values"]) for r in _least(values, k).collect()}
    inside = _members(values, coded.columns, {a: h for a, (h, n) in rows.items() if n == len(h)})
    up = {a: a for a in coded.columns}

    def top(a):
        while up[a] != a:
            a = up[a]
        return a

    names = sorted(rows)
    for i, a in enumerate(names):
        for b in names[:i]:
            small, large = (a, b) if rows[a][1] <= rows[b][1] else (b, a)
            # A set that its sketch holds whole was looked up value by value.
            share = inside.get((small, large), 0) / rows[small][1] if rows[small][1] == len(rows[small][0]) else containment(*rows[a], *rows[b])
            if share >= min_overlap:
                x, y = sorted((top(a), top(b)))
                up[y] = x
    roots = sorted({top(a) for a in coded.columns})
    return {a: roots.index(top(a)) for a in coded.columns}
