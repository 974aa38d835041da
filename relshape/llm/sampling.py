"""Bounded samples of rows, for fitting on the driver: bounded in rows and in bytes, whatever keys repeat.

A row's draw is the hash of its id and its text: rows without id differ by their texts, and equal rows are one row of the sample.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Bytes of text that a sample brings to the driver at most.
SAMPLE_BYTES = 48 << 20


def draw(salt: int = 0) -> Column:
    """A number that id and text decide."""
    return F.xxhash64("doc_id", "text", F.lit(salt))


def chance_of(share: float) -> Column:
    """Whether a row's draw is among the lowest ``share`` of all."""
    return F.shiftright(F.col("_draw"), 1) < F.lit(round((2 * min(share, 1.0) - 1) * (1 << 62)))


def labelled(docs: DataFrame, labels: DataFrame, label: str, most: int, salt: int = 0, most_bytes: int = SAMPLE_BYTES) -> list[tuple[int, str, int]]:
    """(doc_id, text, label) of about ``most`` texts of each label 0 and 1, in order; all of them where there are fewer.

    Of an id with several labels the largest counts.  Ids are drawn first, by label, so that few of the labels travel to the texts."""
    by_id = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(label).cast("int").alias("_y"))
    counts = {r["_y"]: r["count"] for r in by_id.groupBy("_y").count().collect()}
    if not counts:
        return []
    number = F.pmod(F.xxhash64("doc_id", F.lit(salt)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    share = F.create_map(*[F.lit(x) for y, c in counts.items() for x in (y, min(1.0, 1.1 * most / c))])
    ids = by_id.where(number < share[F.col("_y")])  # its expected size is bounded by most, so it is sent to all executors
    rows = docs.select("doc_id", "text").where("text is not null").join(F.broadcast(ids), "doc_id")
    return sorted((r["doc_id"], r["text"], r["_y"]) for r in _fetch(rows, ["_y"], {y: most for y in counts}, salt, most_bytes))


def unlabelled(docs: DataFrame, most: int, total: int, salt: int = 0, most_bytes: int = SAMPLE_BYTES) -> list[str]:
    """About ``most`` of ``total`` texts, in order of id and text."""
    rows = docs.select("doc_id", "text").where("text is not null").withColumn("_draw", draw(salt)).where(chance_of(1.1 * most / max(total, 1))).drop("_draw")
    found = _fetch(rows.withColumn("_y", F.lit(0)), ["_y"], {0: most}, salt, most_bytes)
    return [t for _, _, t in sorted((r["doc_id"] is not None, r["doc_id"] or 0, r["text"]) for r in found)]


def _fetch(rows: DataFrame, groups: list[str], most: dict, salt: int, most_bytes: int) -> list:
    """The rows with the lowest draws, ``most`` in each group, while their bytes last: first draws and sizes, then the texts chosen by them."""
    drawn = rows.withColumn("_draw", draw(salt))
    listed = drawn.select("_draw", F.octet_length("text").alias("_size"), *groups).distinct().orderBy("_draw").limit(3 * sum(most.values())).collect()
    left, bytes_left, chosen = dict(most), {y: most_bytes // len(most) for y in most}, []
    for r in listed:
        y = r[groups[0]]
        if left[y] and r["_size"] <= bytes_left[y]:
            left[y] -= 1
            bytes_left[y] -= r["_size"]
            chosen.append((r["_draw"],))
    if not chosen:
        return []
    keys = rows.sparkSession.createDataFrame(chosen, "_draw long")  # as many rows as ``most`` says
    return drawn.join(F.broadcast(keys), "_draw", "left_semi").drop("_draw").distinct().collect()
