"""Samples to mine dependencies from, and how far they agree with the whole."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class ValueSample:
    """Keeps the rows whose value of ``key`` falls into a share of the hash space: every kept value keeps all its rows, so
    values and pairs shrink alike and strengths stay comparable.  The key is the attribute whose groups matter most
    (by default the first column)."""

    share: float
    seed: int = 0
    key: str | None = None

    def rows(self, coded: DataFrame) -> DataFrame:
        key = self.key or coded.columns[0]
        return coded.where(F.pmod(F.xxhash64(F.coalesce(F.col(f"`{key}`"), F.lit("")), F.lit(self.seed)), F.lit(1 << 20)) < int(self.share * (1 << 20)))


@dataclass(frozen=True)
class RowSample:
    """Keeps single rows: the plain contrast; groups lose members and dependencies look stronger than they are."""

    share: float
    seed: int = 0

    def rows(self, coded: DataFrame) -> DataFrame:
        return coded.sample(self.share, seed=self.seed)


def agreement(found: set[tuple[str, str]], truth: set[tuple[str, str]]) -> dict[str, float]:
    """Precision and recall of a set of edges."""
    both = len(found & truth)
    return {"edges": len(found), "precision": both / len(found) if found else 1.0, "recall": both / len(truth) if truth else 1.0}
