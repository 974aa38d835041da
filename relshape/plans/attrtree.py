"""The attribute tree: units under the unit that determines them, by longest paths; groups are units with one parent."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.softfd import Edge, accepted
from .depgraph import ROOT, Graph, Paths, Unit, exact_longest_paths, longest_paths


@dataclass
class Tree:
    """parent of each unit (ROOT for the top), with the depth of its path and what was done to cycles."""

    parent: dict[Unit, Unit]
    depth: dict[Unit, int] = field(default_factory=dict)
    log: list[tuple[str, str, str]] = field(default_factory=list)

    @property
    def groups(self) -> dict[Unit, list[Unit]]:
        """Units by parent: the attribute groups."""
        out: dict[Unit, list[Unit]] = {}
        for u, p in sorted(self.parent.items()):
            out.setdefault(p, []).append(u)
        return out

    @property
    def merged(self) -> list[Unit]:
        return sorted(u for u in self.parent if len(u) > 1)

    def unit_of(self, attribute: str) -> Unit:
        return next(u for u in self.parent if attribute in u)

    def below(self, unit: Unit) -> list[Unit]:
        """All units under ``unit``."""
        groups, out, front = self.groups, [], [unit]
        while front:
            for u in groups.get(front.pop(0), []):
                out.append(u)
                front.append(u)
        return out

    def above(self, unit: Unit) -> list[Unit]:
        """Ancestors, nearest first, ROOT last."""
        out = []
        while unit != ROOT:
            unit = self.parent[unit]
            out.append(unit)
        return out

    def height(self) -> int:
        return max(self.depth.values(), default=0)

    def text(self) -> str:
        """The tree as indented lines."""
        groups, lines = self.groups, []

        def write(unit: Unit, indent: int) -> None:
            for u in groups.get(unit, []):
                lines.append("  " * indent + "+".join(u))
                write(u, indent + 1)

        write(ROOT, 0)
        return "\n".join(lines)

    def graphviz(self) -> str:
        name = lambda u: "+".join(u) or "ROOT"
        return "digraph tree {\n" + "".join(f'  "{name(p)}" -> "{name(u)}";\n' for u, p in sorted(self.parent.items())) + "}"

    def table(self, spark: SparkSession) -> DataFrame:
        """node, parent, depth, group_size as rows."""
        groups = self.groups
        rows = [("+".join(u), "+".join(p) or "ROOT", self.depth.get(u, 0), len(groups[p])) for u, p in sorted(self.parent.items())]
        return spark.createDataFrame(rows, "node string, parent string, depth int, group_size int")


def build_tree(attributes: list[str], edges: list[Edge], alpha: float = 0.99, formula: str = "discounted", cycles: str = "weakest", heuristic: str = "longest", seed: int | None = None, inclusive: bool = False) -> Tree:
    """Graph, cycle rules, longest paths, groups.  ``heuristic="strongest"`` hangs each unit under its strongest direct determinant instead."""
    held = [(e.lhs, e.rhs, e.strength(formula)) for e in accepted(edges, alpha, formula, inclusive)]
    g = Graph.of(attributes, held)
    g.resolve_bidirectional(seed)
    if cycles == "exact":
        paths = exact_longest_paths(g, seed=seed)
    else:
        g.break_cycles()
        paths = longest_paths(g, seed)
    if heuristic == "strongest":
        paths = _strongest(g, paths)
    return Tree(paths.parent, paths.depth, g.log)


def _strongest(g: Graph, paths: Paths) -> Paths:
    """Each unit's parent is its strongest direct determinant that lies higher up."""
    parent = {}
    for u in g.succ:
        found = [(s, paths.depth[a], a) for a, out in g.succ.items() for v, s in out.items() if v == u and paths.depth[a] < paths.depth[u]]
        parent[u] = max(found, key=lambda x: (x[0], -x[1], x[2]))[2] if found else ROOT
    depth: dict[Unit, int] = {}

    def level(u: Unit) -> int:
        if u not in depth:
            depth[u] = 1 if parent[u] == ROOT else level(parent[u]) + 1
        return depth[u]

    for u in parent:
        level(u)
    return Paths(depth, parent)


def materialize_tree(flat: DataFrame, tree: Tree) -> dict[str, DataFrame]:
    """One deduplicated table for each group, with its parent's attributes to link by."""
    out = {}
    for parent, units in tree.groups.items():
        columns = [a for a in [*parent, *[x for u in units for x in u]]]
        out["+".join(parent) or "ROOT"] = flat.select(*[F.col(f"`{c}`") for c in columns]).dropDuplicates()
    return out
