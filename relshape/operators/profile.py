"""Profile of every attribute: density, distinct values, modal value and its share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.canon import canonical, family

#: Attributes whose values are too large to be compared.
OPAQUE = "o"


def attributes(flat: DataFrame) -> list[str]:
    return list(flat.columns)


def families(flat: DataFrame) -> dict[str, str]:
    return {f.name: family(f.dataType) for f in flat.schema.fields}


def encoded(flat: DataFrame) -> DataFrame:
    """All columns in canonical form (strings), under their own names."""
    return flat.select(*[canonical(F.col(f"`{f.name}`"), f.dataType).alias(f.name) for f in flat.schema.fields])


def long_form(coded: DataFrame) -> DataFrame:
    """attr (number), value: one row for each cell."""
    cells = [F.struct(F.lit(i).alias("attr"), F.col(f"`{c}`").alias("value")) for i, c in enumerate(coded.columns)]
    return coded.select(F.explode(F.array(*cells)).alias("c")).select("c.attr", "c.value")


def profile_attributes(flat: DataFrame, coded: DataFrame | None = None) -> DataFrame:
    """attr, position, family, records, non_null, density, distinct_values (NULL counts as one where it occurs), mode, mode_count, mode_freq.

    The modal value is the most frequent one; of equals, a value comes before NULL and the smaller text first.
    One shuffle over distinct (attribute, value); counts are summed before it.
    """
    coded = encoded(flat) if coded is None else coded
    counts = long_form(coded).groupBy("attr", "value").agg(F.count("*").alias("n"))
    first = F.min(F.struct((-F.col("n")).alias("m"), F.col("value").isNull().alias("none"), F.col("value").alias("v")))
    kinds = families(flat)
    names = F.array(*[F.lit(c) for c in flat.columns])
    tags = F.array(*[F.lit(kinds[c]) for c in flat.columns])
    p = counts.groupBy("attr").agg(
        F.sum("n").alias("records"), F.sum(F.when(F.col("value").isNotNull(), F.col("n")).otherwise(0)).alias("non_null"), F.count("*").alias("distinct_values"), first.alias("_f")
    )
    return p.select(
        F.element_at(names, F.col("attr") + 1).alias("attr"),
        F.col("attr").alias("position"),
        F.element_at(tags, F.col("attr") + 1).alias("family"),
        "records",
        "non_null",
        (F.col("non_null") / F.col("records")).alias("density"),
        "distinct_values",
        F.col("_f.v").alias("mode"),
        (-F.col("_f.m")).alias("mode_count"),
        (-F.col("_f.m") / F.col("records")).alias("mode_freq"),
    )


def group_cardinality(coded: DataFrame, groups: dict[str, list[str]]) -> dict[str, int]:
    """Distinct rows of several column groups in one job, of canonical values or of their numbers; rows that are NULL throughout do not count."""
    if not groups:
        return {}

    kinds = dict(coded.dtypes)

    def row(columns: list[str]) -> Column:
        some = F.coalesce(*[F.col(f"`{c}`") for c in columns]).isNotNull()
        # No canonical value is empty; of numbers (values' hashes) 0 stands for NULL.
        cells = [F.coalesce(F.col(f"`{c}`"), F.lit("" if kinds[c] == "string" else 0)) for c in columns]
        # Two seeds: 128 bits stand for the row.
        return F.when(some, F.struct(F.xxhash64(*cells).alias("a"), F.xxhash64(F.lit(7), *cells).alias("b")))

    names = list(groups)
    cells = F.array(*[F.struct(F.lit(i).alias("g"), row(groups[n]).alias("h")) for i, n in enumerate(names)])
    rows = coded.select(F.explode(cells).alias("c")).select("c.g", "c.h.a", "c.h.b").where("a is not null")
    found = {r["g"]: r["n"] for r in rows.distinct().groupBy("g").agg(F.count("*").alias("n")).collect()}
    return {n: found.get(i, 0) for i, n in enumerate(names)}
