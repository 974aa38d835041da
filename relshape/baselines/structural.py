"""One table for each object of the nested form: the mapping that looks at structure only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def mirror(df: DataFrame, root: str = "record") -> dict[str, DataFrame]:
    """Tables by path, with the record id to link them; objects that are absent give no row."""
    keyed = df.withColumn("_doc", F.sha2(F.to_json(F.struct(*[f"`{c}`" for c in df.columns])), 256))
    out: dict[str, DataFrame] = {}

    def visit(name: str, kind: T.StructType, at) -> None:
        atoms = [f.name for f in kind.fields if not isinstance(f.dataType, T.StructType)]
        rows = keyed if at is None else keyed.where(at.isNotNull())
        out[name] = rows.select("_doc", *[(F.col(f"`{a}`") if at is None else at[a]).alias(a) for a in atoms])
        for f in kind.fields:
            if isinstance(f.dataType, T.StructType):
                visit(f"{name}.{f.name}", f.dataType, F.col(f"`{f.name}`") if at is None else at[f.name])

    visit(root, df.schema, None)
    return out
