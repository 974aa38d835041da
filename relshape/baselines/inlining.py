"""Inlining on an element graph: one node for each element name; relations for elements without or with several owners."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass
class Element:
    """A named object: where it occurs (paths), its own atoms, and its child elements."""

    name: str
    paths: list[str] = field(default_factory=list)
    atoms: dict[str, T.DataType] = field(default_factory=dict)
    owners: set[str] = field(default_factory=set)
    repeated: bool = False


def element_graph(schema: T.StructType, root: str = "record", flat: bool = False) -> dict[str, Element]:
    """Elements by name; objects with the same key share one.  ``flat`` gives the single element of a table without nesting."""
    nodes: dict[str, Element] = {}

    def visit(name: str, kind: T.StructType, path: str, owner: str | None, repeated: bool) -> None:
        e = nodes.setdefault(name, Element(name))
        e.paths.append(path)
        e.repeated |= repeated
        if owner is not None:
            e.owners.add(f"{owner}/{path.rsplit('.', 1)[-1]}@{len(e.paths)}")
        for f in kind.fields:
            t = f.dataType
            sub = f"{path}.{f.name}" if path else f.name
            if isinstance(t, T.StructType) and not flat:
                visit(f.name, t, sub, name, False)
            elif isinstance(t, T.ArrayType) and isinstance(t.elementType, T.StructType) and not flat:
                visit(f.name, t.elementType, sub + "[]", name, True)
            else:
                e.atoms.setdefault(f.name, t)

    visit(root, schema, "", None, False)
    return nodes


@dataclass
class Inlined:
    """A relation: the element it stands for, its places (paths) and, for each place, column to path inside it."""

    name: str
    paths: list[str]
    columns: dict[str, str]


def _relations(schema: T.StructType, root: str, own, flat: bool) -> dict[str, Inlined]:
    nodes = element_graph(schema, root, flat)
    chosen = {n for n, e in nodes.items() if n == root or own(e)}

    def columns(kind: T.StructType, prefix: str, path: str, out: dict[str, str]) -> dict[str, str]:
        for f in kind.fields:
            t = f.dataType
            if isinstance(t, T.StructType) and not flat:
                if f.name not in chosen:
                    columns(t, f"{prefix}{f.name}_", f"{path}{f.name}.", out)
            elif not (isinstance(t, T.ArrayType) and isinstance(t.elementType, T.StructType)) or flat:
                out[prefix + f.name] = path + f.name
        return out

    def find(path: str) -> T.StructType:
        t: T.DataType = schema
        for part in [p for p in path.split(".") if p]:
            t = t[part.removesuffix("[]")].dataType
            t = t.elementType if part.endswith("[]") else t
        return t

    out = {}
    for n in sorted(chosen):
        e = nodes[n]
        cols: dict[str, str] = {}
        for p in e.paths:
            columns(find(p), "", "", cols)
        out[n] = Inlined(n, e.paths, cols)
    return out


def shared(schema: T.StructType, root: str = "record", flat: bool = False, repeated: str = "relation") -> dict[str, Inlined]:
    """Relations for the root, for elements with several places, and (``repeated="relation"``) for those inside arrays."""
    return _relations(schema, root, lambda e: len(e.paths) > 1 or e.repeated and repeated == "relation", flat)


def hybrid(schema: T.StructType, root: str = "record", flat: bool = False) -> dict[str, Inlined]:
    """As ``shared``, but elements with several places are inlined too unless they repeat."""
    return _relations(schema, root, lambda e: e.repeated, flat)


def merged_roles(relations: dict[str, Inlined]) -> list[tuple[str, str]]:
    """Pairs of places that share a relation: what inlining takes for the same entity."""
    return sorted((a, b) for r in relations.values() for i, a in enumerate(r.paths) for b in r.paths[i + 1 :])


def load(df: DataFrame, relations: dict[str, Inlined], root: str = "record") -> dict[str, DataFrame]:
    """Rows of each relation, one for each occurrence: this encoding does not deduplicate.  Each has its owner's record id."""
    keyed = df.withColumn("_doc", F.sha2(F.to_json(F.struct(*[f"`{c}`" for c in df.columns])), 256))
    out = {}
    for n, r in relations.items():
        parts = []
        for p in r.paths:
            rows, at = keyed, None
            for part in [x for x in p.split(".") if x]:
                step = F.col(f"`{part.removesuffix('[]')}`") if at is None else at[part.removesuffix("[]")]
                if part.endswith("[]"):
                    rows = rows.withColumn("_item", F.explode(step))
                    at = F.col("_item")
                else:
                    at = step

            def value(path: str, at=at) -> Column:
                c = at
                for x in path.split("."):
                    c = F.col(f"`{x}`") if c is None else c[x]
                return c

            have = _paths_of(df.schema, p)
            picked = rows if at is None else rows.where(at.isNotNull())
            parts.append(picked.select("_doc", F.lit(p or root).alias("_place"), *[(value(x) if x in have else F.lit(None)).alias(c) for c, x in r.columns.items()]))
        out[n] = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts)
    return out


def _paths_of(schema: T.StructType, at: str) -> set[str]:
    t: T.DataType = schema
    for part in [p for p in at.split(".") if p]:
        t = t[part.removesuffix("[]")].dataType
        t = t.elementType if part.endswith("[]") else t
    out = set()

    def go(kind: T.StructType, path: str) -> None:
        for f in kind.fields:
            out.add(path + f.name)
            if isinstance(f.dataType, T.StructType):
                go(f.dataType, f"{path}{f.name}.")

    go(t, "")
    return out
