"""From matched subtrees to relations: groups, canonical subtrees, attribute mapping, and which groups become relations.

A schema is a set of relations and, for every place where records refer to one, a *role*: which record attribute fills which
column there, and which further roles its foreign keys lead to.  Loading and rebuilding only follow roles.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from ..operators.matching import Match
from .attrtree import Tree
from .depgraph import ROOT, Unit
from .entities import Subtree, subtrees


@dataclass
class MatchGroup:
    """Subtrees of one entity; the canonical one stays."""

    canonical: Subtree
    members: list[Subtree]


@dataclass
class Relation:
    """A relation: attribute columns, and foreign keys (column name to relation name)."""

    name: str
    root: Unit
    attributes: list[str] = field(default_factory=list)
    keys: dict[str, str] = field(default_factory=dict)
    cause: str = "root"
    cardinality: int | None = None


@dataclass
class Role:
    """A place that refers to a relation: column to record attribute, foreign key to role."""

    relation: str
    columns: dict[str, str]
    refs: dict[str, Role] = field(default_factory=dict)

    def walk(self):
        yield self
        for r in self.refs.values():
            yield from r.walk()


@dataclass
class Schema:
    relations: dict[str, Relation]
    root: Role
    groups: list[MatchGroup]
    logical_entities: list[str]
    warnings: list[tuple[str, str, str]]

    @property
    def mapping(self) -> list[tuple[str, str, str, str]]:
        """(record attribute, relation, column, path of foreign keys from the root)."""
        out = []

        def go(role: Role, path: str) -> None:
            out.extend((a, role.relation, c, path) for c, a in role.columns.items())
            for fk, r in role.refs.items():
                go(r, f"{path}.{fk}" if path else fk)

        go(self.root, "")
        return sorted(out)

    def mapping_table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.mapping, "attribute string, relation string, physical string, path string")

    def ddl(self, types: dict[str, str]) -> str:
        """CREATE TABLE statements; types are those of the record attributes that name the columns."""
        out = []
        for r in self.relations.values():
            lines = ["  id BIGINT PRIMARY KEY", *[f"  {c} {types.get(c, 'string').upper()}" for c in r.attributes], *[f"  {k} BIGINT REFERENCES {t}(id)" for k, t in r.keys.items()]]
            out.append(f"CREATE TABLE {r.name} (\n" + ",\n".join(lines) + "\n);")
        return "\n".join(out)

    def explain(self) -> str:
        out = [f"{r.name} [{r.cause}] ({', '.join(r.attributes)})" + "".join(f"\n    {k} -> {t}" for k, t in r.keys.items()) for r in self.relations.values()]
        return "\n".join([*out, "entities kept inside wider relations: " + (", ".join(self.logical_entities) or "none")])


def group_matches(found: list[Match], grouping: str = "clique") -> tuple[list[list[Subtree]], list[tuple[str, str, str]]]:
    """Groups of mutually matched subtrees, and the triples where matching is not transitive.

    ``components`` joins whatever is connected.  ``clique`` (default) merges best pairs first, and only groups all of whose members match.
    """
    matches = [m for m in found if not m.verdict]
    linked = {frozenset((m.pair.one.root, m.pair.two.root)) for m in matches}
    trees = {s.root: s for m in matches for s in (m.pair.one, m.pair.two)}
    warnings = []
    for b in sorted(trees):
        around = sorted(r for r in trees if frozenset((r, b)) in linked)
        warnings += [("+".join(a), "+".join(b), "+".join(c)) for i, a in enumerate(around) for c in around[i + 1 :] if frozenset((a, c)) not in linked]
    group = {r: [r] for r in trees}
    for m in sorted(matches, key=lambda m: (-len(m.mapping), -m.join_rows, m.pair.one.root, m.pair.two.root)):
        a, b = group[m.pair.one.root], group[m.pair.two.root]
        if a is not b and (grouping == "components" or all(frozenset((x, y)) in linked for x in a for y in b)):
            a += b
            for r in b:
                group[r] = a
    seen = {id(g): g for g in group.values()}
    return [[trees[r] for r in sorted(g)] for g in seen.values() if len(g) > 1], warnings


def _maps(found: list[Match]) -> dict[tuple[Unit, Unit], dict[str, str]]:
    """Attribute maps between matched subtrees in both directions, first choices and adopted partners, one to one."""
    out: dict[tuple[Unit, Unit], dict[str, str]] = {}
    for m in found:
        if m.verdict:
            continue
        one_to_one: dict[str, str] = {}
        for a, b in sorted({**m.adopted, **m.first()}.items(), key=lambda x: (x[0] != m.on[0], -m.hits.get(x, 0), x)):
            if b not in one_to_one.values():
                one_to_one[a] = b
        out[m.pair.one.root, m.pair.two.root] = one_to_one
        out[m.pair.two.root, m.pair.one.root] = {b: a for a, b in one_to_one.items()}
    return out


def _route(maps: dict, start: Unit, goal: Unit) -> dict[str, str]:
    """The attribute map from one subtree to another, through others where they were not matched themselves."""
    front, seen = [(start, None)], {start}
    while front:
        at, so_far = front.pop(0)
        for (a, b), m in sorted(maps.items()):
            if a == at and b not in seen:
                through = m if so_far is None else {x: m[y] for x, y in so_far.items() if y in m}
                if b == goal:
                    return through
                seen.add(b)
                front.append((b, through))
    return {}


def _name(unit: Unit) -> str:
    return re.sub(r"\W", "_", min(unit, key=lambda a: (not a.lower().endswith(("id", "key")), a))) if unit else "root"


def build_schema(tree: Tree, found: list[Match], cardinality, target: str = "row", epsilon: float | None = None, grouping: str = "clique", leaf_units: str = "entity") -> Schema:
    """The relations.  ``cardinality`` maps column groups (name to columns) to distinct rows, in one call.

    A merged subtree's root always gets a relation; another group gets one if it has at least ``epsilon`` fewer rows than the
    relation that it would be condensed into (0.5 for row stores, 0.9 for column stores).
    """
    eps = epsilon if epsilon is not None else {"row": 0.5, "column": 0.9}[target]
    all_trees = {s.root: s for s in subtrees(tree, leaf_units)}
    grouped, warnings = group_matches(found, grouping)
    maps = _maps(found)
    removed: dict[Unit, tuple[Unit, dict[str, str]]] = {}  # non-canonical root: canonical root, attribute map
    gone: set[Unit] = set()
    groups: list[MatchGroup] = []
    depth = lambda s: len(tree.above(s.root))
    for members in sorted(grouped, key=lambda g: (-max(len(s.attributes) for s in g), min(s.root for s in g))):
        left = [s for s in members if s.root not in gone]
        if not left:
            continue
        canonical = max(left, key=lambda s: (len(s.attributes), -depth(s), tuple(-ord(c) for c in s.name)))
        for s in left:  # a subtree that encloses the canonical one takes its place
            if canonical.root in tree.below(s.root):
                canonical = s
        groups.append(MatchGroup(canonical, members))
        for s in left:
            if s.root != canonical.root:
                removed[s.root] = (canonical.root, _route(maps, s.root, canonical.root))
                gone |= {s.root, *tree.below(s.root)}
    merged = {g.canonical.root for g in groups}
    by_parent = tree.groups

    # Breadth-first over what is left; which groups become relations by size is decided on counts taken at once.
    alive = [u for u in tree.parent if u not in gone]
    columns = {"root": [a for u in by_parent.get(ROOT, []) for a in u]}
    for u in alive:
        if u in by_parent or u in merged:
            columns["+".join(u)] = [*u, *[a for v in by_parent.get(u, []) if v not in gone for a in v]]
    cards = cardinality(columns)
    relations: dict[str, Relation] = {"root": Relation("root", ROOT, cardinality=cards["root"])}
    home: dict[Unit, str] = {ROOT: "root"}  # relation that holds a group
    logical: list[str] = []
    front = [u for u in by_parent.get(ROOT, [])]
    placed: dict[Unit, str] = {u: "root" for u in front}
    order: list[Unit] = []
    while front:
        u = front.pop(0)
        order.append(u)
        at = placed[u]
        if u in removed:
            continue
        children = [v for v in by_parent.get(u, [])]
        cause = None
        if u in merged:
            cause = "match"
        elif u in by_parent:
            above = relations[at].cardinality or 0
            if cards["+".join(u)] <= (1 - eps) * above:
                cause = "cardinality"
            else:
                logical.append("+".join(u))
        if cause:
            name, n = _name(u), 1
            while name in relations:
                n += 1
                name = f"{_name(u)}_{n}"
            relations[name] = Relation(name, u, list(u), {}, cause, cards["+".join(u)])
            relations[at].keys[f"{name}_ref"] = name
            home[u] = name
        else:
            relations[at].attributes += list(u)
            home[u] = at
        for v in children:
            placed[v] = home[u]
            front.append(v)
    children = {n: list(r.keys.items()) for n, r in relations.items()}
    canonical_of = {m.root: g.canonical.root for g in groups for m in g.members}
    # Foreign keys of replaced subtrees, and columns for attributes without a counterpart.
    refs: dict[str, list[tuple[str, Unit]]] = {}
    extra: dict[Unit, list[tuple[str, Unit]]] = {}
    own: dict[Unit, set[str]] = {}

    def key_to(at: str, u: Unit, canonical: Unit) -> str:
        fk = f"{_name(u)}_ref"
        while fk in relations[at].keys:
            fk += "_"
        relations[at].keys[fk] = home[canonical]
        return fk

    def settle_orphans(u: Unit, canonical: Unit, mapping: dict[str, str]) -> None:
        """A nested matched subtree keeps its own entity; what is left becomes columns of the canonical root."""
        at = home[canonical]
        missing = {a for a in all_trees[u].attributes if a not in mapping}
        for w in tree.below(u):
            if w in canonical_of and w != canonical_of[w] and set(w) <= missing and canonical_of[w] in home:
                inner = dict(_route(maps, w, canonical_of[w]))
                removed[w] = (canonical_of[w], inner)
                extra.setdefault(u, []).append((key_to(at, w, canonical_of[w]), w))
                missing -= all_trees[w].attributes
                settle_orphans(w, canonical_of[w], inner)
        taken = {c for r in relations.values() for c in r.attributes}
        own[u] = missing
        for a in sorted(missing):
            column = a if a not in taken else f"{a}_of_{_name(u)}"
            relations[at].attributes.append(column)
            mapping[a] = column

    for u in order:
        if u in removed:
            canonical, mapping = removed[u]
            refs.setdefault(placed[u], []).append((key_to(placed[u], u, canonical), u))
            settle_orphans(u, canonical, mapping)

    def role(name: str, fill: dict[str, str], via: Unit | None = None) -> Role:
        """``fill`` maps columns, and attributes of the canonical tree, to record attributes; ``via`` is the replaced subtree that the role stands for."""
        identity = via is None
        out = Role(name, {c: fill[c] for c in relations[name].attributes if c in fill})
        for fk, t in children[name]:
            below = role(t, fill, via)
            if any(r.columns for r in below.walk()):
                out.refs[fk] = below
        for fk, u in refs.get(name, []):
            canonical, mapping = removed[u]
            if identity:
                out.refs[fk] = role(home[canonical], {c: a for a, c in mapping.items()}, u)
            else:  # this place's own attributes reach the replaced subtree through the canonical one's
                inner = {mapping[a]: fill[a] for a in all_trees[u].attributes - own[u] if a in fill}
                if inner:
                    out.refs[fk] = role(home[canonical], inner, ())
        if via and name == home[removed[via][0]]:
            for fk, w in extra.get(via, []):
                out.refs[fk] = role(home[removed[w][0]], {c: a for a, c in removed[w][1].items()}, w)
        return out

    everything = {a: a for u in tree.parent for a in u if u not in gone}
    return Schema(relations, role("root", everything), groups, logical, warnings)
