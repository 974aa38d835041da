"""Loading records into a schema, and rebuilding the records from it.

A row's key is a digest (128 bits) of its content: of its attributes' values (in the column's type) and of the keys of the rows that it refers to.  All keys of a
record are expressions on the record, so each relation is one projection for each role, a union and a deduplication; no join is
needed to know what refers to what.  Ids number the digests in order: rank inside a prefix bucket plus the counts of the buckets
before it, so no task sorts a whole relation, and the same content always gets the same ids.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.schema import Role, Schema
from ..session import settle

KEY = "_key"


def _types(flat: DataFrame) -> dict:
    return {f.name: f.dataType for f in flat.schema.fields}


def row_key(role: Role, schema: Schema, types: dict) -> Column:
    """Digest of the row that a record has in this role; NULL where the record has none (all its values are NULL).

    Whether there is a row is asked of the values, not of the text: a key that names its text twice would hold its references'
    texts four times, theirs eight times, and so on."""
    r = schema.relations[role.relation]
    parts = [c.alias(f"a{i}") for i, c in _values(role, schema, types)]
    parts += [row_key(role.refs[k], schema, types).alias(f"k{i}") for i, k in enumerate(r.keys) if k in role.refs]
    if not parts:
        return F.lit(None).cast("binary")
    text = F.to_json(F.struct(*parts), {"timestampFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"})
    return F.when(has_row(role, schema, types), F.unhex(F.substring(F.sha2(text, 256), 1, 32)))


def _values(role: Role, schema: Schema, types: dict) -> list[tuple[int, Column]]:
    """A role's attribute values by their places in the relation, in the columns' types."""
    r = schema.relations[role.relation]
    return [(i, F.col(f"`{role.columns[c]}`").cast(column_type(c, r.name, schema, types))) for i, c in enumerate(r.attributes) if c in role.columns]


def has_row(role: Role, schema: Schema, types: dict) -> Column:
    """Whether a record has any value in this role or in those that it refers to."""
    some = [c.isNotNull() for _, c in _values(role, schema, types)]
    some += [has_row(role.refs[k], schema, types) for k in schema.relations[role.relation].keys if k in role.refs]
    return reduce(Column.__or__, some, F.lit(False))


def column_type(column: str, relation: str, schema: Schema, types: dict):
    """The type of a relation's column: that of the record attribute it is named after, or of the first one mapped to it."""
    return types.get(column) or types[next(x.columns[column] for x in schema.root.walk() if x.relation == relation and column in x.columns)]


def role_rows(flat: DataFrame, role: Role, schema: Schema) -> DataFrame:
    """The rows of one role: key, attributes, and the keys of referred rows under their foreign key's name."""
    types = _types(flat)
    r = schema.relations[role.relation]
    if role is not schema.root:
        flat = _distinct(flat, list(dict.fromkeys(a for x in role.walk() for a in x.columns.values())))
    out = [row_key(role, schema, types).alias(KEY)]
    for c in r.attributes:
        kind = column_type(c, r.name, schema, types)
        out.append((F.col(f"`{role.columns[c]}`").cast(kind) if c in role.columns else F.lit(None).cast(kind)).alias(c))
    out += [(row_key(role.refs[k], schema, types) if k in role.refs else F.lit(None).cast("binary")).alias(k) for k in r.keys]
    return flat.where(has_row(role, schema, types)).select(*out)


def _distinct(flat: DataFrame, columns: list[str]) -> DataFrame:
    """The distinct values of some columns, so that few keys are computed; -0.0, which is equal to 0.0, stays apart as its key does."""
    types = _types(flat)
    if any(isinstance(types[c], (T.ArrayType, T.MapType, T.StructType, T.VariantType)) for c in columns):
        return flat
    signs = {c: f"\x00{i}" for i, c in enumerate(columns) if isinstance(types[c], (T.DoubleType, T.FloatType))}
    minus = [F.coalesce((F.col(f"`{c}`") == 0) & F.col(f"`{c}`").cast("string").startswith("-"), F.lit(False)).alias(s) for c, s in signs.items()]
    rows = flat.select(*[f"`{c}`" for c in columns], *minus).distinct()
    back = lambda c: F.when(F.col(signs[c]), F.lit(-0.0).cast(types[c])).otherwise(F.col(f"`{c}`")).alias(c)
    return rows.select(*[back(c) if c in signs else F.col(f"`{c}`") for c in columns])


def content(flat: DataFrame, schema: Schema) -> dict[str, DataFrame]:
    """Deduplicated rows of every relation, still referring to each other by key."""
    roles: dict[str, list[Role]] = {}
    for role in schema.root.walk():
        roles.setdefault(role.relation, []).append(role)
    return {n: reduce(DataFrame.unionByName, [role_rows(flat, r, schema) for r in rs]).dropDuplicates([KEY]) for n, rs in roles.items()}


def with_ids(rows: DataFrame) -> DataFrame:
    """``rows`` with an integer id from 1, in order of their keys."""
    bucket = F.substring(F.hex(F.substring(KEY, 1, 2)), 1, 3)
    counted = rows.groupBy(bucket.alias("_b")).agg(F.count("*").alias("_n"))  # 4096 rows at most
    before = counted.withColumn("_before", F.coalesce(F.sum("_n").over(Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    ranked = rows.withColumn("_b", bucket).withColumn("_r", F.row_number().over(Window.partitionBy("_b").orderBy(KEY)))
    return ranked.join(F.broadcast(before.select("_b", "_before")), "_b").withColumn("id", (F.col("_r") + F.col("_before")).cast("long")).drop("_b", "_r", "_before")


def load(flat: DataFrame, schema: Schema, keys: bool = False, durable: bool = True) -> dict[str, DataFrame]:
    """Relations with ids and foreign keys; with ``keys`` the digests stay."""
    rows = {n: with_ids(settle(df, f"rows-{n}") if durable else df) for n, df in content(flat, schema).items()}
    ids = {n: df.select(F.col(KEY).alias("_k"), F.col("id").alias("_id")) for n, df in rows.items()}
    out = {}
    for n, df in rows.items():
        r = schema.relations[n]
        for k, target in r.keys.items():
            if target in ids:
                # A row without this key gets one that no row has, from its own: such rows may be most, and must not meet in one task.
                df = df.withColumn(k, F.coalesce(k, F.concat(F.lit(b"-"), KEY)))
                df = df.join(ids[target].withColumnRenamed("_k", k).withColumnRenamed("_id", f"{k}__id"), k, "left").drop(k).withColumnRenamed(f"{k}__id", k)
            else:
                df = df.withColumn(k, F.lit(None).cast("long"))
        out[n] = df.select("id", *r.attributes, *r.keys, *([KEY] if keys else []))
    return out


def reconstruct(relations: dict[str, DataFrame], schema: Schema, columns: list[str]) -> DataFrame:
    """The distinct flat records again, by left joins along the foreign keys."""
    n = iter(range(10**6))

    def attach(df: DataFrame, role: Role, tag: str, got: dict[str, str]) -> DataFrame:
        got |= {a: f"{tag}{c}" for c, a in role.columns.items()}
        for fk, sub in role.refs.items():
            t = f"r{next(n)}_"
            right = relations[sub.relation]
            df = df.join(right.select(*[F.col(f"`{c}`").alias(f"{t}{c}") for c in right.columns]), F.col(f"`{tag}{fk}`") == F.col(f"`{t}id`"), "left")
            df = attach(df, sub, t, got)
        return df

    top = relations["root"]
    got: dict[str, str] = {}
    joined = attach(top.select(*[F.col(f"`{c}`").alias(f"t_{c}") for c in top.columns]), schema.root, "t_", got)
    return joined.select(*[F.col(f"`{got[c]}`").alias(c) for c in columns if c in got])


def write(relations: dict[str, DataFrame], folder: str, partition: dict[str, str] | None = None) -> None:
    """One Parquet table for each relation."""
    for n, df in relations.items():
        w = df.write.mode("overwrite")
        if partition and n in partition:
            w = w.partitionBy(partition[n])
        w.parquet(f"{folder}/{n}.parquet")


def read(spark: SparkSession, folder: str, schema: Schema) -> dict[str, DataFrame]:
    return {n: spark.read.parquet(f"{folder}/{n}.parquet") for n in schema.relations}
