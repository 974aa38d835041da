"""Generic encoding: one row for each document, key and value, in three relations by type."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

KINDS = {"bool": "boolean", "text": "string", "num": "double"}


def _kind(t: T.DataType) -> str:
    if isinstance(t, T.BooleanType):
        return "bool"
    return "num" if isinstance(t, T.NumericType) else "text"


def _leaves(t: T.DataType, at: Column, path: str):
    """(path, column, type) of atomic values outside arrays; arrays come as (path, column, array type)."""
    if isinstance(t, T.StructType):
        for f in t.fields:
            yield from _leaves(f.dataType, at[f.name], f"{path}.{f.name}" if path else f.name)
    else:
        yield path, at, t


def encode(df: DataFrame, doc: Column | str) -> dict[str, DataFrame]:
    """{bool, text, num}: doc, key, value.  NULL gives no row; a nested key is its full path, an array element has its place in brackets."""
    doc = F.col(doc) if isinstance(doc, str) else doc
    flat = [leaf for f in df.schema.fields for leaf in _leaves(f.dataType, F.col(f"`{f.name}`"), f.name)]
    cells: dict[str, list[Column]] = {k: [] for k in KINDS}
    frames: dict[str, list[DataFrame]] = {k: [] for k in KINDS}
    for path, column, t in flat:
        if isinstance(t, T.ArrayType):
            items = df.select(doc.alias("doc"), F.posexplode(column).alias("pos", "item"))
            for sub, inner, kind in _leaves(t.elementType, F.col("item"), ""):
                if isinstance(kind, (T.ArrayType, T.MapType)):
                    inner, kind = F.to_json(F.struct(inner.alias("v"))), T.StringType()
                k = _kind(kind)
                key = F.concat(F.lit(f"{path}["), F.col("pos"), F.lit("]" + (f".{sub}" if sub else "")))
                frames[k].append(items.select("doc", key.alias("key"), inner.cast(KINDS[k]).alias("value")).where("value is not null"))
        else:
            k = _kind(t)
            cells[k].append(F.struct(F.lit(path).alias("key"), column.cast(KINDS[k]).alias("value")))
    out = {}
    for k, type_name in KINDS.items():
        parts = frames[k]
        if cells[k]:
            rows = df.select(doc.alias("doc"), F.explode(F.array(*cells[k])).alias("c")).select("doc", "c.key", "c.value").where("value is not null")
            parts = [rows, *parts]
        out[k] = parts[0] if parts else df.sparkSession.createDataFrame([], f"doc string, key string, value {type_name}")
        for p in parts[1:]:
            out[k] = out[k].unionByName(p)
    return out


def decode(rows: dict[str, DataFrame], keys: dict[str, str]) -> DataFrame:
    """Documents again: one column for each key (key to kind), by pivot with known values."""
    out = None
    for k in KINDS:
        wanted = [x for x, kind in keys.items() if kind == k]
        if not wanted:
            continue
        part = rows[k].groupBy("doc").pivot("key", wanted).agg(F.first("value"))
        out = part if out is None else out.join(part, "doc", "full_outer")
    return out
