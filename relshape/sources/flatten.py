"""Nested records to flat tables: one column for each atomic path, one row for each record.

Objects are opened by column references (a narrow projection, pruned into the scan).  Arrays of objects become child tables of
their own, linked to their owner by its record id and by position; arrays of atoms too; maps become rows of key and value.
Names that clash after joining a path's parts are told apart by a number.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

OWNER, POSITION = "_owner", "_pos"


@dataclass
class FlatSet:
    """A flat table and, by path, those of the arrays and maps it held."""

    root: DataFrame
    children: dict[str, FlatSet] = field(default_factory=dict)
    paths: dict[str, str] = field(default_factory=dict)

    def all(self, name: str = "root"):
        """(name, flat table) of all levels."""
        yield name, self.root
        for path, child in self.children.items():
            yield from child.all(path if name == "root" else f"{name}.{path}")


def record_id(columns: list[str]) -> Column:
    """A key of a record that depends on its content only."""
    return F.sha2(F.to_json(F.struct(*[F.col(f"`{c}`") for c in columns])), 256)


def with_record_id(df: DataFrame, keys: list[str] | None = None, name: str = "_rid") -> DataFrame:
    """``df`` with a record id: the given keys' value, or the hash of the whole record."""
    if keys and len(keys) == 1:
        return df.withColumn(name, F.col(keys[0]).cast("string"))
    return df.withColumn(name, record_id(keys or df.columns))


def _walk(kind: T.StructType, at: Column | None, path: tuple[str, ...]):
    for f in kind.fields:
        column = F.col(f"`{f.name}`") if at is None else at.getField(f.name)
        where = (*path, f.name)
        if isinstance(f.dataType, T.StructType):
            yield from _walk(f.dataType, column, where)
        else:
            yield where, column, f.dataType


def flatten(df: DataFrame, sep: str = "_", arrays: str = "child", maps: str = "rows", keys: list[str] | None = None, max_iterations: int | None = None) -> FlatSet:
    """The flat form of ``df``; ``arrays="opaque"`` keeps arrays as values, ``max_iterations=1`` leaves child tables out."""
    atoms, nested, paths, used = [], [], {}, set()
    for path, column, kind in _walk(df.schema, None, ()):
        inner = arrays == "child" and isinstance(kind, T.ArrayType) or maps == "rows" and isinstance(kind, T.MapType)
        name, n = sep.join(path), 1
        while name in used:
            n += 1
            name = f"{sep.join(path)}{sep}{n}"
        used.add(name)
        paths[name] = ".".join(path)
        (nested if inner else atoms).append((name, path, column, kind))
    root = df.select(*[c.alias(n) for n, _, c, _ in atoms])
    out = FlatSet(root, {}, paths)
    if not nested or max_iterations == 1:
        return out
    owned = with_record_id(df, keys, OWNER)
    for name, path, column, kind in nested:
        if isinstance(kind, T.MapType):
            child = owned.select(OWNER, F.explode(column).alias("key", "value"))
        else:
            child = owned.select(OWNER, F.posexplode(column).alias(POSITION, "item"))
            if isinstance(kind.elementType, T.StructType):
                child = child.select(OWNER, POSITION, "item.*")
        out.children[".".join(path)] = flatten(child, sep, arrays, maps, None, None if max_iterations is None else max_iterations - 1)
    return out


def split_conflicts(df: DataFrame, text: str, attributes: list[str], on_conflict: str = "split") -> DataFrame:
    """Attributes of a JSON text whose types conflict between records.

    ``split`` gives attr@num, attr@bool and attr@str, each filled where the value has that type; ``string`` one text column.
    """
    raw = F.try_parse_json(F.col(text))
    out = []
    for a in attributes:
        v = F.try_variant_get(raw, f"$.{a}", "string")
        kind = F.schema_of_variant(F.variant_get(raw, f"$.{a}", "variant"))
        if on_conflict == "string":
            out.append(v.alias(a))
            continue
        number = kind.rlike("^(BIGINT|DOUBLE|DECIMAL|FLOAT)")
        out.append(F.when(number, F.try_variant_get(raw, f"$.{a}", "double")).alias(f"{a}@num"))
        out.append(F.when(kind == "BOOLEAN", F.try_variant_get(raw, f"$.{a}", "boolean")).alias(f"{a}@bool"))
        out.append(F.when(~number & (kind != "BOOLEAN") & (kind != "VOID"), v).alias(f"{a}@str"))
    return df.select(*df.columns, *out)


def expand_json(df: DataFrame, column: str, schema: str, sep: str = "_") -> DataFrame:
    """A JSON text column opened into columns of its own."""
    kind = T._parse_datatype_string(schema)
    parsed = F.from_json(F.col(column), schema)
    return df.select(*[c for c in df.columns if c != column], *[parsed.getField(f.name).alias(f"{column}{sep}{f.name}") for f in kind.fields])
