"""Which subtrees describe the same kind of entity, from the values they hold.

The first step asks for pairs of records whose parent values agree, the second counts how often attributes agree on them.  The
join is never made: the number of joined records is the sum over values of n1 * n2, and the number of agreements of two
attributes is the sum over (parent value, value) of the products of their counts.  Group-bys give the same numbers: those that
count a pair of values come together in one list, whose products are added up; frequent values cost one row each.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from decimal import Decimal
from functools import reduce
from itertools import product

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.attrtree import Tree
from ..plans.entities import Pair, Subtree, pairs, subtrees
from .profile import encoded, families
from .softfd import GROUPED_ROWS, _whole


@dataclass
class Match:
    """A compared pair: the parent attributes joined on, the joined records, the attribute mapping, and the verdict ("" is a match).

    A redundant match follows from one of enclosing subtrees: it was not counted, its numbers are those of the enclosing match."""

    pair: Pair
    on: tuple[str, str]
    join_rows: int
    hits: dict[tuple[str, str], int]
    mapping: dict[str, list[str]]
    verdict: str = ""
    redundant: bool = False
    counted: bool = True
    adopted: dict[str, str] = field(default_factory=dict)

    @property
    def orphans(self) -> list[str]:
        return sorted(a for a in self.pair.attributes_one if a not in self.mapping)

    def first(self) -> dict[str, str]:
        """Each mapped attribute's first choice."""
        return {a: b[0] for a, b in self.mapping.items()}


def parent_counts(coded: DataFrame, parents: list[str]) -> DataFrame:
    """p (number), v, n: how many records hold each value of each parent attribute; NULL joins nothing."""
    cells = F.array(*[F.struct(F.lit(i).alias("p"), F.col(f"`{p}`").alias("v")) for i, p in enumerate(parents)])
    return coded.select(F.explode(cells).alias("c")).select("c.p", "c.v").where("v is not null").groupBy("p", "v").agg(F.count("*").alias("n"))


def parent_join(coded: DataFrame, p1: str, p2: str) -> DataFrame:
    """The step-one join itself, for small inputs: pairs of records with equal parent values."""
    left = coded.select(*[F.col(f"`{c}`").alias(f"l_{c}") for c in coded.columns])
    right = coded.select(*[F.col(f"`{c}`").alias(f"r_{c}") for c in coded.columns])
    return left.join(right, F.col(f"`l_{p1}`") == F.col(f"`r_{p2}`"))


def join_sizes(coded: DataFrame, combos: list[tuple[str, str]], counts: DataFrame | None = None) -> dict[tuple[str, str], int]:
    """Joined records of each pair of parent attributes; ``counts`` (attr, h, n) has how many records hold each value, if it is known."""
    parents = sorted({p for c in combos for p in c})
    if not parents:
        return {}
    at = {p: i for i, p in enumerate(parents)}
    if counts is None:
        n = parent_counts(coded, parents)
    else:
        place = F.element_at(F.array(*[F.lit(at.get(c)).cast("int") for c in coded.columns]), F.col("attr") + 1)
        n = counts.select(place.alias("p"), F.col("h").alias("v"), "n").where("p is not null")
    wanted = {(at[a], at[b]): (a, b) for a, b in combos}
    left, right = n.select(F.col("p").alias("p1"), "v", F.col("n").alias("n1")), n.select(F.col("p").alias("p2"), "v", F.col("n").alias("n2"))
    codes = [a * len(parents) + b for a, b in wanted]
    rows = left.join(right, "v").where((F.col("p1") * len(parents) + F.col("p2")).isin(codes)).groupBy("p1", "p2").agg(F.sum(F.col("n1").cast("decimal(19,0)") * F.col("n2").cast("decimal(19,0)")).alias("j"))
    found = {wanted[r["p1"], r["p2"]]: int(r["j"]) for r in rows.collect()}
    return {c: found.get(c, 0) for c in combos}


def attr_matrix(coded: DataFrame, cases: list[tuple[str, str, frozenset[str], frozenset[str]]], method: str = "counts", null_equal: bool = False, clusters: dict[str, int] | None = None) -> list[dict[tuple[str, str], int]]:
    """Agreements of attribute pairs on the joined records, for each case (p1, p2, attributes 1, attributes 2).

    ``method="join"`` makes the join (a check for small inputs).  With ``clusters`` only attributes of one cluster are compared: an attribute
    without a partner is not counted at all, and values meet within their cluster only.
    """
    if not cases:
        return []
    allowed = lambda a, b: clusters is None or clusters.get(a) == clusters.get(b)
    cases = [(p1, p2, *_partnered(s1, s2, clusters)) for p1, p2, s1, s2 in cases]
    if method == "join":
        out = []
        for p1, p2, s1, s2 in cases:
            j = parent_join(coded, p1, p2)
            same = lambda a, b: F.col(f"`l_{a}`").eqNullSafe(F.col(f"`r_{b}`")) if null_equal else F.col(f"`l_{a}`") == F.col(f"`r_{b}`")
            cells = [(a, b) for a, b in product(sorted(s1), sorted(s2)) if allowed(a, b)]
            row = j.agg(*[F.count_if(same(a, b)).alias(f"c{i}") for i, (a, b) in enumerate(cells)]).first()
            out.append({c: row[i] for i, c in enumerate(cells) if row[i]})
        return out
    if not any(s1 for _, _, s1, _ in cases):
        return [{} for _ in cases]
    # Each (parent, attribute) that some case counts, and the cases that ask for two of them together.
    need = {pa: i for i, pa in enumerate(sorted({(p, a) for p1, p2, s1, s2 in cases for p, attrs in ((p1, s1), (p2, s2)) for a in attrs}))}
    asked: dict[tuple[int, int], list[tuple[int, tuple[str, str]]]] = {}
    for k, (p1, p2, s1, s2) in enumerate(cases):
        for a, b in product(s1, s2):
            if allowed(a, b):
                asked.setdefault((need[p1, a], need[p2, b]), []).append((k, (a, b)))
    domain = F.element_at(F.array(*[F.lit(clusters[a] if clusters else 0) for _, a in need]), F.col("i") + 1)
    counts = value_counts(coded, list(need), null_equal).withColumn("domain", domain)
    # The counts of a pair of values come one after another.
    together = counts.repartition("domain", "v", "x").sortWithinPartitions("domain", "v", "x")
    products, alone = _products(np.array(sorted(asked), np.int64).reshape(-1, 2), len(need)), any(i == j for i, j in asked)
    rows = together.mapInArrow(lambda batches: products(_together(batches, alone)), "pair long, hits decimal(38,0)").groupBy("pair").agg(F.sum("hits").alias("hits"))
    out = [{} for _ in cases]
    for r in rows.collect():
        for k, cell in asked[divmod(r["pair"], len(need))]:
            out[k][cell] = int(r["hits"])
    return out


def value_counts(coded: DataFrame, need: list[tuple[str, str]], null_equal: bool = False) -> DataFrame:
    """i (number of the (parent, attribute)), v, x, c: records for each parent value and attribute value.

    Records are first counted by all that one parent needs together: a parent that determines its attributes leaves few rows to take apart."""
    of: dict[str, list[str]] = {}
    for p, a in need:
        of.setdefault(p, []).append(a)
    alike: dict[frozenset[str], list[str]] = {}
    for p, attrs in of.items():
        alike.setdefault(frozenset({p, *attrs}), []).append(p)
    value = lambda a: F.coalesce(F.col(f"`{a}`").cast("string"), F.lit("\x00")) if null_equal else F.col(f"`{a}`")
    at, parts = {pa: i for i, pa in enumerate(need)}, []
    for columns, parents in alike.items():
        few = coded.groupBy(*[f"`{c}`" for c in sorted(columns)]).agg(F.count("*").alias("\x00n"))
        cells = F.array(*[F.struct(F.lit(at[p, a]).alias("i"), F.col(f"`{p}`").alias("v"), value(a).alias("x")) for p in parents for a in of[p]])
        parts.append(few.select("\x00n", F.explode(cells).alias("e")).select("e.*", F.col("\x00n").alias("n")).where("v is not null and x is not null"))
    return reduce(DataFrame.unionAll, parts).groupBy("i", "v", "x").agg(F.sum("n").alias("c"))


#: Pairs that a worker holds at once.
HELD_PAIRS = 1 << 21


def _products(asked: np.ndarray, n: int):
    """Sums of c * c over the pairs asked for, from lists of numbers and their counts."""

    def run(batches):
        wanted = np.zeros((n, n), bool)
        wanted[asked[:, 0], asked[:, 1]] = True
        for batch in batches:
            ends = batch.column(0).offsets.to_numpy()
            ids, counts = (batch.column(k).flatten().to_numpy() for k in (0, 1))
            ends = ends - ends[0]
            sizes = np.diff(ends)
            pairs = np.cumsum(sizes.astype(np.int64) ** 2)
            at = 0
            while at < len(sizes):
                to = max(at + 1, int(np.searchsorted(pairs, (pairs[at - 1] if at else 0) + HELD_PAIRS)))
                width = np.repeat(sizes[at:to], sizes[at:to])
                one = np.repeat(np.arange(ends[at], ends[to]), width)
                first = np.repeat(np.repeat(ends[at:to], sizes[at:to]), width)
                two = first + np.arange(len(one)) - np.repeat(np.cumsum(width) - width, width)
                live = wanted[ids[one], ids[two]]
                one, two = one[live], two[live]
                if len(one):
                    c = counts if float(counts.max()) ** 2 * len(one) < 2**62 else counts.astype(object)
                    pair = ids[one].astype(np.int64) * n + ids[two]
                    order = np.argsort(pair, kind="stable")
                    found, starts = np.unique(pair[order], return_index=True)
                    hits = np.add.reduceat((c[one] * c[two])[order], starts)
                    yield pa.RecordBatch.from_arrays([pa.array(found), pa.array([Decimal(int(h)) for h in hits], pa.decimal128(38, 0))], ["pair", "hits"])
                at = to

    return run


def _together(batches, alone: bool):
    """Lists of numbers and counts, one for each domain and values, of rows sorted by these; ``alone`` keeps lists of one."""
    kept = None

    def groups(table: pa.Table, starts: np.ndarray) -> pa.RecordBatch:
        sizes = np.diff(np.append(starts, table.num_rows))
        held = alone | (sizes > 1)
        ends, rows = np.append(0, np.cumsum(sizes[held])).astype(np.int32), np.repeat(held, sizes)
        return pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(ends), pa.array(table.column(c).to_numpy()[rows])) for c in ("i", "c")], ["i", "c"])

    for table in _whole(GROUPED_ROWS)(batches):
        table = table if kept is None else pa.concat_tables([kept, table])
        new = np.zeros(table.num_rows - 1, bool)
        for c in ("domain", "v", "x"):
            key = pa.concat_arrays(table.column(c).chunks)
            new |= pc.not_equal(key.slice(1), key.slice(0, len(key) - 1)).to_numpy(zero_copy_only=False)
        starts = np.append(0, np.flatnonzero(new) + 1)
        # The last group may go on in the next batch.
        yield groups(table.slice(0, starts[-1]), starts[:-1])
        kept = table.slice(starts[-1])
    if kept is not None:
        yield groups(kept, np.zeros(1, np.int64))


def _partnered(one: frozenset[str], two: frozenset[str], clusters: dict[str, int] | None) -> tuple[frozenset[str], frozenset[str]]:
    """The attributes of either side that have one of their cluster on the other."""
    if clusters is None:
        return one, two
    both = {clusters.get(a) for a in one} & {clusters.get(b) for b in two}
    return tuple(frozenset(a for a in side if clusters.get(a) in both) for side in (one, two))


def cells(found: list[Match], clusters: dict[str, int] | None = None) -> int:
    """How many pairs of attributes were counted for these matches and rejected pairs (of the combination that stands for each pair)."""
    tested = [_partnered(m.pair.attributes_one, m.pair.attributes_two, clusters) for m in found if m.counted]
    return sum(sum(clusters is None or clusters.get(a) == clusters.get(b) for a, b in product(one, two)) for one, two in tested)


def match_attributes(hits: dict[tuple[str, str], int], join_rows: int, alpha: float) -> dict[str, list[str]]:
    """For each attribute the ones it agrees with most, if often enough; ties in order of name."""
    best: dict[str, list[tuple[int, str]]] = {}
    for (a, b), h in hits.items():
        if join_rows and h / join_rows >= alpha**2:
            best.setdefault(a, []).append((h, b))
    return {a: sorted(b for h, b in found if h == max(found)[0]) for a, found in best.items()}


def verdict(pair: Pair, on: tuple[str, str], join_rows: int, mapping: dict[str, list[str]], records: int, min_join_fraction: float) -> str:
    if not join_rows:
        return "no common parent value"
    if join_rows < min_join_fraction * records:
        return "small join"
    if 2 * len(mapping) <= min(len(pair.attributes_one), len(pair.attributes_two)):
        return "minority mapped"
    # The joined attributes agree by construction: something else on either side has to agree too.
    if not any(a != on[0] and set(bs) - {on[1]} for a, bs in mapping.items()):
        return "parents only"
    return ""


def match_entities(flat: DataFrame, tree: Tree, alpha: float = 0.99, min_join_fraction: float | None = None, leaf_units: str = "entity", method: str = "counts", null_equal: bool = False, clusters: dict[str, int] | None = None, nested: str = "exploit", partner_orphans: bool = True, coded: DataFrame | None = None, records: int | None = None, counts: DataFrame | None = None) -> list[Match]:
    """All compared pairs, matches and rejected ones with the reason.

    ``nested="exploit"`` goes from enclosing subtrees to those inside: a pair whose roots a match of enclosing subtrees maps onto each other,
    with most of its attributes, follows from that match and is not counted again.  ``partner_orphans`` lets an unmapped
    attribute of a matched pair take the mapping that a matched subtree around it inside has.
    """
    coded = encoded(flat) if coded is None else coded
    records = coded.count() if records is None else records
    fraction = 1 - alpha if min_join_fraction is None else min_join_fraction
    kinds = families(flat)
    compared = pairs(subtrees(tree, leaf_units), tree)
    combos = {p: [(a, b) for a, b in product(p.one.root, p.two.root) if kinds[a] == kinds[b] and (clusters is None or clusters.get(a) == clusters.get(b))] for p in compared}
    sizes = join_sizes(coded, sorted({c for cs in combos.values() for c in cs}), counts)
    found: dict[Pair, Match] = {}
    for wave in _waves(compared) if nested == "exploit" else [compared]:
        live = []
        for p in wave:
            if nested == "exploit" and (m := _implied(p, found)):
                found[p] = m
            else:
                live += [(p, c) for c in combos[p] if sizes[c] and sizes[c] >= fraction * records]
        by_pair: dict[Pair, list[Match]] = {}
        matrices = attr_matrix(coded, [(a, b, p.attributes_one, p.attributes_two) for p, (a, b) in live], method, null_equal, clusters)
        for (p, c), hits in zip(live, matrices, strict=True):
            mapping = match_attributes(hits, sizes[c], alpha)
            by_pair.setdefault(p, []).append(Match(p, c, sizes[c], hits, mapping, verdict(p, c, sizes[c], mapping, records, fraction)))
        for p in wave:
            if p in by_pair:
                # Of merged parents: the combination with most mapped attributes, then the larger join.
                found[p] = min(by_pair[p], key=lambda m: (bool(m.verdict), -len(m.mapping), -m.join_rows, m.on))
            elif p not in found:
                best = max(((sizes[c], c) for c in combos[p]), default=(0, ("", "")))
                found[p] = Match(p, best[1], best[0], {}, {}, verdict(p, best[1], best[0], {}, records, fraction), counted=False)
    out = [found[p] for p in compared]
    if partner_orphans:
        _partner_orphans(out)
    return out


def _inside(small: Subtree, large: Subtree) -> bool:
    return small.root != large.root and small.attributes <= large.attributes


def _around(outer: Pair, inner: Pair) -> list[bool]:
    """How an enclosing pair holds another: False if side by side, True if crosswise."""
    return [crossed for crossed, (a, b) in ((False, (inner.one, inner.two)), (True, (inner.two, inner.one))) if _inside(a, outer.one) and _inside(b, outer.two)]


def _waves(compared: list[Pair]) -> list[list[Pair]]:
    """Pairs in the order of testing: each after all pairs that enclose it."""
    depth: dict[Pair, int] = {}
    for p in sorted(compared, key=lambda p: -len(p.one.attributes) - len(p.two.attributes)):
        depth[p] = 1 + max((depth[q] for q in depth if _around(q, p)), default=-1)
    return [[p for p in compared if depth[p] == d] for d in range(max(depth.values(), default=-1) + 1)]


def _implied(p: Pair, found: dict[Pair, Match]) -> Match | None:
    """The match that follows from an enclosing one."""
    for outer in found.values():
        if outer.verdict:
            continue
        for crossed in _around(outer.pair, p):
            hits = {(b, a) if crossed else (a, b): h for (a, b), h in outer.hits.items()}
            pairs_of = [(b, a) if crossed else (a, b) for a, bs in outer.mapping.items() for b in bs]
            mapping: dict[str, list[str]] = {}
            for a, b in pairs_of:
                if a in p.attributes_one and b in p.attributes_two:
                    mapping.setdefault(a, []).append(b)
            on = next(((a, b) for a in p.one.root for b in mapping.get(a, ()) if b in p.two.root), None)
            if on and 2 * len(mapping) > min(len(p.attributes_one), len(p.attributes_two)) and not verdict(p, on, outer.join_rows, mapping, 0, 0):
                return Match(p, on, outer.join_rows, {c: hits[c] for c in ((a, b) for a, bs in mapping.items() for b in bs)}, mapping, redundant=True, counted=False)
    return None


def _partner_orphans(found: list[Match]) -> None:
    matches = [m for m in found if not m.verdict]
    for outer in matches:
        for orphan in outer.orphans:
            for inner in matches:
                if inner is outer or not _inside(inner.pair.one, outer.pair.one) and not _inside(inner.pair.two, outer.pair.one):
                    continue
                partner = inner.first().get(orphan) or {b: a for a, b in inner.first().items()}.get(orphan)
                if partner and partner in outer.pair.attributes_two and partner not in outer.first().values():
                    outer.adopted[orphan] = partner
                    break


def matches_table(flat: DataFrame, found: list[Match]) -> DataFrame:
    """Compared pairs as rows."""
    rows = [(m.pair.one.name, m.pair.two.name, m.on[0], m.on[1], m.join_rows, len(m.mapping), len(m.pair.attributes_one), not m.verdict, m.verdict, m.redundant) for m in found]
    return flat.sparkSession.createDataFrame(rows, "one string, two string, parent_one string, parent_two string, join_rows long, mapped int, attributes int, matched boolean, reason string, redundant boolean")


def attribute_matches_table(flat: DataFrame, found: list[Match]) -> DataFrame:
    """Attribute mappings of the matched pairs, ties ranked."""
    rows = [(m.pair.one.name, m.pair.two.name, a, b, r + 1, m.hits[a, b], m.hits[a, b] / m.join_rows, False) for m in found if not m.verdict for a, bs in sorted(m.mapping.items()) for r, b in enumerate(bs)]
    rows += [(m.pair.one.name, m.pair.two.name, a, b, 1, 0, 0.0, True) for m in found if not m.verdict for a, b in sorted(m.adopted.items())]
    return flat.sparkSession.createDataFrame(rows, "one string, two string, attribute_one string, attribute_two string, rank int, hits long, ratio double, adopted boolean")
