"""Connected components of a graph given by its edges, by star contraction; the graph stays distributed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable


def connected_components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """node, component (its smallest node) of all nodes in ``edges`` (columns a and b, long).

    Each round ties every node's larger neighbours to its smallest one, then its smaller neighbours to that; hubs lose their
    edges at once.  It ends when a round changes no edge; an empty graph gives an empty table.
    """
    e = F.col
    now = durable(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "components")
    mark = None
    for _ in range(most_rounds):
        both = now.unionByName(now.select(e("b").alias("a"), e("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        # Larger neighbours go to the smallest of the neighbourhood.
        large = both.join(least, "a").where("b > a").select(e("b").alias("a"), e("m").alias("b")).distinct()
        # Then smaller neighbours, and the node itself.
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.explode(F.array("a", "b")).alias("n"), "m").where("n <> m").select(e("n").alias("a"), e("m").alias("b")).distinct()
        now = durable(small, "components")
        state = now.agg(F.count("*"), F.sum(F.shiftright(F.xxhash64("a", "b"), 20))).first()
        if state == mark:
            break
        mark = state
    else:
        raise RuntimeError("components did not settle")
    roots = now.select("b").distinct().select(e("b").alias("node"), e("b").alias("component"))
    return now.select(e("a").alias("node"), e("b").alias("component")).unionByName(roots)
