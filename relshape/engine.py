"""The three phases in one call."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators.clusters import domain_clusters
from .operators.load import load, reconstruct
from .operators.matching import Match, match_entities
from .operators.profile import encoded, group_cardinality
from .operators.softfd import Edge, Profile, mine, some_counts, with_nulls, written_counts, written_numbers
from .plans.attrtree import Tree, build_tree
from .plans.schema import Schema, build_schema
from .sources.flatten import FlatSet


@dataclass
class Synthesis:
    """What the phases found for a flat table."""

    flat: DataFrame
    profile: list[Profile]
    edges: list[Edge]
    tree: Tree
    matches: list[Match]
    schema: Schema
    seconds: dict[str, float] = field(default_factory=dict)

    def load(self, **options) -> dict[str, DataFrame]:
        return load(self.flat, self.schema, **options)

    def rebuild(self, relations: dict[str, DataFrame]) -> DataFrame:
        return reconstruct(relations, self.schema, self.flat.columns)


@dataclass
class Dependencies:
    """What the first phase found, with the values as the later phases read them."""

    flat: DataFrame
    coded: DataFrame
    numbers: DataFrame
    counts: DataFrame
    profile: list[Profile]
    edges: list[Edge]
    tree: Tree
    seconds: float = 0.0


def find_dependencies(flat: DataFrame, alpha: float = 0.99, formula: str = "discounted", nulls: str = "value", cycles: str = "weakest", heuristic: str = "longest", seed: int | None = None, mining: dict | None = None) -> Dependencies:
    """The first phase alone: dependencies and the attribute tree."""
    start = time.time()
    coded = encoded(flat)
    # Values as 64-bit numbers, written once: both phases that compare values read them.
    numbers = written_numbers(coded)
    counts = written_counts(numbers)
    profile, edges = mine(flat, alpha, formula, nulls, coded=coded, numbers=numbers, counts=counts, **(mining or {}))
    tree = build_tree([p.name for p in profile], edges, alpha, formula, cycles, heuristic, seed)
    return Dependencies(flat, coded, numbers, counts, profile, edges, tree, time.time() - start)


def find_matches(found: Dependencies, alpha: float = 0.99, leaf_units: str = "entity", matching: dict | None = None) -> list[Match]:
    """The second phase: subtrees that describe the same kind of entity."""
    records = found.profile[0].records if found.profile else 0
    # Attributes are compared within clusters of overlapping domains, unless ``matching`` says otherwise.
    values = with_nulls(found.numbers)
    counts = some_counts(found.counts)
    options = {"clusters": domain_clusters(found.flat, coded=values, values=counts.select("attr", F.xxhash64("h").alias("h"))) if "clusters" not in (matching or {}) else None} | (matching or {})
    return match_entities(found.flat, found.tree, alpha, leaf_units=leaf_units, coded=values, records=records, counts=counts, **options)


def design(found: Dependencies, matches: list[Match], target: str = "row", epsilon: float | None = None, grouping: str = "clique", leaf_units: str = "entity") -> Schema:
    """The third phase: relations."""
    return build_schema(found.tree, matches, lambda groups: group_cardinality(with_nulls(found.numbers), groups), target, epsilon, grouping, leaf_units)


def synthesize(flat: DataFrame, alpha: float = 0.99, target: str = "row", epsilon: float | None = None, formula: str = "discounted", nulls: str = "value", cycles: str = "weakest", heuristic: str = "longest", grouping: str = "clique", leaf_units: str = "entity", seed: int | None = None, mining: dict | None = None, matching: dict | None = None) -> Synthesis:
    """Mine dependencies, match entities, design relations.  Nothing is loaded yet."""
    found = find_dependencies(flat, alpha, formula, nulls, cycles, heuristic, seed, mining)
    start = time.time()
    matches = find_matches(found, alpha, leaf_units, matching)
    middle = time.time()
    schema = design(found, matches, target, epsilon, grouping, leaf_units)
    return Synthesis(flat, found.profile, found.edges, found.tree, matches, schema, {"phase1": found.seconds, "phase2": middle - start, "phase3": time.time() - middle})


def synthesize_all(flatset: FlatSet, **options) -> dict[str, Synthesis]:
    """Every level of a nested input as a problem of its own; link columns of child tables take part as attributes."""
    return {name: synthesize(df, **options) for name, df in flatset.all()}
