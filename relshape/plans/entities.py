"""Subtrees of the attribute tree as candidate entities, and the pairs to compare."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations

from .attrtree import Tree
from .depgraph import ROOT, Unit


@dataclass(frozen=True)
class Subtree:
    """The unit that identifies an entity, and all attributes at and below it."""

    root: Unit
    attributes: frozenset[str]

    @property
    def name(self) -> str:
        return "+".join(self.root)


def subtrees(tree: Tree, leaf_units: str = "entity") -> list[Subtree]:
    """One for each unit with a group; with ``leaf_units="entity"`` also merged units without one (they describe themselves)."""
    groups, out = tree.groups, []
    for u in tree.parent:
        if u in groups or leaf_units == "entity" and len(u) > 1:
            out.append(Subtree(u, frozenset(a for x in [u, *tree.below(u)] for a in x)))
    return sorted(out, key=lambda s: s.root)


@dataclass(frozen=True)
class Pair:
    """Two subtrees in comparing order (the smaller first); ``nested`` if one lies inside the other, whose part outside is compared."""

    one: Subtree
    two: Subtree
    attributes_one: frozenset[str]
    attributes_two: frozenset[str]
    nested: bool = False


def pairs(found: list[Subtree], tree: Tree) -> list[Pair]:
    out = []
    for a, b in combinations(found, 2):
        below_a, below_b = set(tree.below(a.root)), set(tree.below(b.root))
        x, y, nested = a.attributes, b.attributes, False
        if b.root in below_a:
            x, nested = x - y, True
        elif a.root in below_b:
            y, nested = y - x, True
        one, two = ((a, x), (b, y)) if (len(x), a.root) <= (len(y), b.root) else ((b, y), (a, x))
        out.append(Pair(one[0], two[0], one[1], two[1], nested))
    return out


def ancestors(tree: Tree, unit: Unit) -> list[Unit]:
    return [u for u in tree.above(unit) if u != ROOT]
