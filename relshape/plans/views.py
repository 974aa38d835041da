"""Record and entity views over the relations: only the relations that a query's columns need are joined."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .schema import Role, Schema


def _needs(role: Role, columns: set[str]) -> bool:
    return any(a in columns for r in role.walk() for a in r.columns.values())


def record_view(relations: dict[str, DataFrame], schema: Schema, columns: list[str]) -> DataFrame:
    """The given record attributes, one row for each root row; foreign keys that lead to none of them are not followed."""
    wanted, numbers = set(columns), iter(range(10**6))
    got: dict[str, str] = {}

    def attach(df: DataFrame, role: Role, tag: str) -> DataFrame:
        got.update({a: f"{tag}{c}" for c, a in role.columns.items() if a in wanted})
        for fk, sub in role.refs.items():
            if not _needs(sub, wanted):
                continue
            t = f"r{next(numbers)}_"
            keep = ["id", *[c for c, a in sub.columns.items() if a in wanted], *[k for k, r in sub.refs.items() if _needs(r, wanted)]]
            right = relations[sub.relation].select(*[F.col(f"`{c}`").alias(f"{t}{c}") for c in keep])
            df = attach(df.join(right, F.col(f"`{tag}{fk}`") == F.col(f"`{t}id`"), "left"), sub, t)
        return df

    top = relations["root"]
    joined = attach(top.select(*[F.col(f"`{c}`").alias(f"t_{c}") for c in top.columns]), schema.root, "t_")
    return joined.select(*[F.col(f"`{got[c]}`").alias(c) for c in columns])


def entity_view(relations: dict[str, DataFrame], relation: str, columns: list[str], keys: dict[str, str] | None = None) -> DataFrame:
    """Columns of one entity in whatever role it occurs; ``keys`` (foreign key to relation) widens it by those relations' columns."""
    df = relations[relation]
    for fk, other in (keys or {}).items():
        right = relations[other].select(F.col("id").alias("_id"), *[c for c in columns if c in relations[other].columns])
        df = df.join(right, F.col(fk) == F.col("_id"), "left")
    return df.select(*columns)


def register(relations: dict[str, DataFrame], schema: Schema, prefix: str = "") -> list[str]:
    """Temporary views: each relation, the wide ``records``, and an entity view for each group that was kept inside a wider relation."""
    made = []
    for n, df in relations.items():
        df.createOrReplaceTempView(f"{prefix}{n}")
        made.append(f"{prefix}{n}")
    columns = [a for a, *_ in schema.mapping]
    record_view(relations, schema, columns).createOrReplaceTempView(f"{prefix}records")
    made.append(f"{prefix}records")
    for name in schema.logical_entities:
        first = name.split("+")
        home = next((r for r in schema.relations.values() if set(first) <= set(r.attributes)), None)
        if home is not None:
            view = f"{prefix}entity_{first[0]}"
            relations[home.name].select(*first).distinct().createOrReplaceTempView(view)
            made.append(view)
    return made
