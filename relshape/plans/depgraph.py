"""The dependency graph on the driver: 2-cycles are merged or broken, what cycles remain are broken, longest paths are found.

Nodes are units (sorted tuples of attributes).  Successor sets are direct successors in the mined graph.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, field

Unit = tuple[str, ...]
ROOT: Unit = ()


def _luck(seed: int | None, *units: Unit) -> tuple:
    """How ties are ordered: by name, or by a seeded hash of the names."""
    names = tuple("\x1f".join(u) for u in units)
    return names if seed is None else (hashlib.sha256(f"{seed}{names}".encode()).hexdigest(), *names)


@dataclass
class Graph:
    """A weighted digraph; ``log`` tells which rule did what."""

    succ: dict[Unit, dict[Unit, float]]
    log: list[tuple[str, str, str]] = field(default_factory=list)

    @classmethod
    def of(cls, attributes: list[str], edges: list[tuple[str, str, float]]) -> Graph:
        succ: dict[Unit, dict[Unit, float]] = {(a,): {} for a in attributes}
        for a, b, s in edges:
            if a != b:
                succ[(a,)][(b,)] = s
        return cls(succ)

    def cycles2(self) -> list[tuple[Unit, Unit]]:
        return [(a, b) for a in self.succ for b in self.succ[a] if a < b and a in self.succ[b]]

    def drop(self, a: Unit, b: Unit, why: str) -> None:
        del self.succ[a][b]
        self.log.append((why, "+".join(a), "+".join(b)))

    def merge(self, a: Unit, b: Unit) -> None:
        """One unit for both; of parallel edges the stronger counts."""
        new = tuple(sorted(a + b))
        out: dict[Unit, float] = {}
        for u in (a, b):
            for v, s in self.succ.pop(u).items():
                if v not in (a, b):
                    out[v] = max(s, out.get(v, 0.0))
        for v in self.succ.values():
            found = [v.pop(u) for u in (a, b) if u in v]
            if found:
                v[new] = max(found)
        self.succ[new] = out
        self.log.append(("merge", "+".join(a), "+".join(b)))

    def same_successors(self, a: Unit, b: Unit) -> bool:
        return self.succ[a].keys() - {b} == self.succ[b].keys() - {a}

    def resolve_bidirectional(self, seed: int | None = None) -> None:
        """Merges to a fixpoint; then breaks one 2-cycle, strongest first, and tries merging again."""
        while pairs := self.cycles2():
            pairs.sort(key=lambda p: (-(self.succ[p[0]][p[1]] + self.succ[p[1]][p[0]]), _luck(seed, *p)))
            able = next((p for p in pairs if self.same_successors(*p)), None)
            if able:
                self.merge(*able)
                continue
            a, b = pairs[0]
            na, nb = len(self.succ[a].keys() - {b}), len(self.succ[b].keys() - {a})
            if na != nb:
                self.drop(*((a, b) if na < nb else (b, a)), "fewer successors")
            elif (sa := self.succ[a][b]) != (sb := self.succ[b][a]):
                self.drop(*((a, b) if sa < sb else (b, a)), "weaker")
            else:
                self.drop(*((a, b) if _luck(seed, a, b) > _luck(seed, b, a) else (b, a)), "tie")

    def components(self) -> list[list[Unit]]:
        """Strongly connected components, without recursion."""
        index: dict[Unit, int] = {}
        low: dict[Unit, int] = {}
        stack, on, out, n = [], set(), [], 0
        for start in sorted(self.succ):
            if start in index:
                continue
            index[start] = low[start] = n
            n += 1
            stack.append(start)
            on.add(start)
            work = [(start, iter(sorted(self.succ[start])))]
            while work:
                node, rest = work[-1]
                for v in rest:
                    if v not in index:
                        index[v] = low[v] = n
                        n += 1
                        stack.append(v)
                        on.add(v)
                        work.append((v, iter(sorted(self.succ[v]))))
                        break
                    if v in on:
                        low[node] = min(low[node], index[v])
                else:
                    work.pop()
                    if work:
                        low[work[-1][0]] = min(low[work[-1][0]], low[node])
                    if low[node] == index[node]:
                        part = []
                        while True:
                            v = stack.pop()
                            on.discard(v)
                            part.append(v)
                            if v == node:
                                break
                        out.append(sorted(part))
        return out

    def break_cycles(self) -> None:
        """Deletes the weakest edge inside each remaining cycle until none is left."""
        while knots := [c for c in self.components() if len(c) > 1]:
            for part in knots:
                inside = [(s, a, b) for a in part for b, s in self.succ[a].items() if b in part]
                s, a, b = min(inside, key=lambda x: (x[0], x[1], x[2]))
                self.drop(a, b, "cycle")


@dataclass
class Paths:
    """Depth (edges from ROOT) and predecessor of each unit on its longest path."""

    depth: dict[Unit, int]
    parent: dict[Unit, Unit]


def longest_paths(g: Graph, seed: int | None = None) -> Paths:
    """Longest paths from ROOT in an acyclic graph; ties by the strength of the last edge, then by name or seed."""
    before: dict[Unit, list[tuple[Unit, float]]] = {u: [] for u in g.succ}
    open_ = dict.fromkeys(g.succ, 0)
    for a, out in g.succ.items():
        for b, s in out.items():
            before[b].append((a, s))
            open_[b] += 1
    ready = sorted(u for u, n in open_.items() if not n)
    depth: dict[Unit, int] = {}
    parent: dict[Unit, Unit] = {}
    while ready:
        u = ready.pop()
        best = max(before[u], key=lambda e: (depth[e[0]], e[1], tuple(-ord(c) for c in "".join(_luck(seed, e[0])))), default=None)
        depth[u], parent[u] = (depth[best[0]] + 1, best[0]) if best else (1, ROOT)
        for v in g.succ[u]:
            open_[v] -= 1
            if not open_[v]:
                ready.append(v)
    if len(depth) < len(g.succ):
        raise ValueError("the graph has a cycle")
    return Paths(depth, parent)


def exact_longest_paths(g: Graph, max_nodes: int = 12, seed: int | None = None) -> Paths:
    """Longest simple paths by trying all of them inside each knot of cycles (up to ``max_nodes`` nodes; larger knots lose their weakest edges first)."""
    for part in g.components():
        while len(part) > max_nodes:
            inside = [(s, a, b) for a in part for b, s in g.succ[a].items() if b in part]
            g.drop(*min(inside, key=lambda x: (x[0], x[1], x[2]))[1:], "cycle")
            part = max((c for c in g.components() if set(c) <= set(part)), key=len)
    order = g.components()[::-1]  # sources first
    depth: dict[Unit, int] = {}
    parent: dict[Unit, Unit] = {}
    strength: dict[Unit, float] = {}

    def offer(node: Unit, d: int, by: Unit, s: float) -> None:
        old = (depth.get(node, 0), strength.get(node, -1.0))
        if (d, s) > old or (d, s) == old and _luck(seed, by) < _luck(seed, parent[node]):
            depth[node], parent[node], strength[node] = d, by, s

    for part in order:
        inside = set(part)
        entry = {u: max([(1, ROOT, 0.0), *((depth[a] + 1, a, g.succ[a][u]) for a in depth if a not in inside and u in g.succ[a])], key=lambda x: (x[0], x[2])) for u in part}
        for first in part:
            d, by, s = entry[first]
            offer(first, d, by, s)
            stack = [(first, d, (first,))]
            while stack:
                node, at, seen = stack.pop()
                for nxt, w in g.succ[node].items():
                    if nxt in inside and nxt not in seen:
                        offer(nxt, at + 1, node, w)
                        stack.append((nxt, at + 1, (*seen, nxt)))
    return Paths(depth, parent)
