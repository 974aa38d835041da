"""Groups of rows handled in Python as a sorted stream, without one call or one Arrow table for each group."""

from __future__ import annotations

import pyarrow as pa


def sorted_groups(batches, key: list[str]):
    """(key values, list of table pieces) of each run of equal keys in a sorted stream of record batches."""
    now, held = None, []
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [batch.column(k).to_pylist() for k in key]
        keys = list(zip(*columns, strict=True))
        start = 0
        for i in range(1, len(keys) + 1):
            if i == len(keys) or keys[i] != keys[start]:
                if keys[start] != now:
                    if held:
                        yield now, held
                    now, held = keys[start], []
                held.append(batch.slice(start, i - start))
                start = i
    if held:
        yield now, held


def column(pieces: list[pa.RecordBatch], name: str) -> pa.Array:
    """One column of a group."""
    arrays = [p.column(name) for p in pieces]
    return arrays[0] if len(arrays) == 1 else pa.concat_arrays(arrays)
