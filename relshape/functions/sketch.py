"""Python functions where no built-in one fits: bottom-k sketches (Arrow) and a table function that flattens JSON."""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T

K = 64


def _smallest(h: np.ndarray) -> list[int]:
    return [int(x) for x in np.unique(h)[:K]]


def _mixed(values: pd.Series) -> np.ndarray:
    return pd.util.hash_array(values.dropna().astype(str).to_numpy(dtype=object)).view(np.int64)


@F.pandas_udf(T.ArrayType(T.LongType()))
def bottom_k_of(values: pd.Series) -> list[int]:
    """The ``K`` smallest hashes of a group's distinct values."""
    return _smallest(_mixed(values))


@F.pandas_udf(T.ArrayType(T.LongType()))
def bottom_k_merge(sketches: pd.Series) -> list[int]:
    """The sketch of a union from the sketches of its parts."""
    parts = [np.asarray(s, np.int64) for s in sketches if s is not None and len(s)]
    return _smallest(np.concatenate(parts)) if parts else []


def leaves(value, path: str = "") -> Iterator[tuple[str, str, str]]:
    """(path, kind, text) of the atoms of a JSON value; NULL gives none."""
    if isinstance(value, dict):
        for k, v in value.items():
            yield from leaves(v, f"{path}.{k}" if path else k)
    elif isinstance(value, list):
        for i, v in enumerate(value):
            yield from leaves(v, f"{path}[{i}]")
    elif value is not None:
        kind = "bool" if isinstance(value, bool) else "num" if isinstance(value, (int, float)) else "text"
        yield path, kind, str(value).lower() if kind == "bool" else str(value)


@F.udtf(returnType=T.StructType([T.StructField(n, T.StringType()) for n in ("path", "kind", "value")]))
class flatten_json:  # noqa: N801
    def eval(self, text: str):
        if text is None:
            return
        try:
            value = json.loads(text)
        except ValueError:
            return
        yield from leaves(value)
