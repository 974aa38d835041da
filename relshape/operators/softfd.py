"""Soft functional dependencies between attributes.

strength(a1, a2) compares the number of values of a1 with the number of distinct (a1, a2) pairs; the discounted form takes the
pairs with a2's modal value out of both.  A dependency holds if the denominator is not zero, the strength exceeds alpha,
and a1 is at least as dense as a2.

All pairs are counted in one pass each batch: a row gives one (pair, value, value) entry for every pair still open, duplicates go before the shuffle,
and both directions and both formulas come from the same counts.  Pairs are closed without counting where the profile decides them:
by density, by a bound (there are at least as many pairs as values on either side), and by uniqueness (a unique attribute determines all).
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.canon import value_hash
from ..session import settle, small_methods, spread
from .profile import encoded, families, long_form

COLUMNS = "lhs string, rhs string, uniq long, pairs long, m long, strength double, plain double, density_l double, density_r double, accepted boolean, accepted_plain boolean, inferred boolean, reason string"


@dataclass(frozen=True)
class Profile:
    """What the tests need to know of an attribute."""

    name: str
    family: str
    records: int
    non_null: int
    distinct: int
    #: The modal value's number; None for NULL.
    mode: int | None
    mode_count: int

    @property
    def density(self) -> float:
        return self.non_null / self.records if self.records else 0.0

    @property
    def unique(self) -> bool:
        return self.distinct == self.records


@dataclass(frozen=True)
class Edge:
    """A tested direction."""

    lhs: str
    rhs: str
    uniq: int
    pairs: int
    m: int
    density_l: float
    density_r: float
    inferred: bool = False

    @property
    def plain(self) -> float | None:
        return self.uniq / self.pairs if self.pairs else None

    @property
    def discounted(self) -> float | None:
        return (self.uniq - self.m) / (self.pairs - self.m) if self.pairs > self.m else None

    def strength(self, formula: str) -> float | None:
        return self.plain if formula == "plain" else self.discounted

    def verdict(self, alpha: float, formula: str, inclusive: bool = False) -> str:
        """Empty if the dependency holds, else the condition that fails."""
        s = self.strength(formula)
        if s is None:
            return "zero denominator"
        if s < alpha or s == alpha and not inclusive:
            return "weak"
        if self.density_l < self.density_r:
            return "sparse"
        return ""


def written_counts(numbers: DataFrame) -> DataFrame:
    """attr (number), h, n: the records that hold each value's number, written, for the profile and the value matching.

    A worker counts the values of its records before anything is shuffled."""
    return settle(numbers.mapInArrow(_count_values, "attr int, h long, n long").groupBy("attr", "h").agg(F.sum("n").alias("n")), "counts")


def some_counts(counts: DataFrame) -> DataFrame:
    """:func:`written_counts` without those of NULL."""
    (none,) = _hash_numbers(counts.sparkSession, [None])
    return counts.where(F.col("h") != none)


def collect_profile(flat: DataFrame, coded: DataFrame, numbers: DataFrame | None = None, counts: DataFrame | None = None) -> list[Profile]:
    """What :func:`profile_attributes` says, counted on numbers (``counts`` are their :func:`written_counts`)."""
    numbers = hashed(coded) if numbers is None else numbers
    (none,) = _hash_numbers(numbers.sparkSession, [None])
    counts = written_counts(numbers) if counts is None else counts
    of_n = counts.groupBy("attr", "n").agg(F.count("*").alias("values"), F.count_if(F.col("h") != none).alias("some"), F.max(F.when(F.col("h") != none, F.col("h"))).alias("h"))
    null = F.sum(F.when(F.col("values") > F.col("some"), F.col("n")).otherwise(0))
    rows = of_n.groupBy("attr").agg(F.sum(F.col("n") * F.col("values")).alias("records"), null.alias("null"), F.sum("values").alias("distinct"), F.max(F.struct("n", "some", "h")).alias("top")).collect()
    found = {numbers.columns[r["attr"]]: r for r in rows}
    # A value comes before NULL; of several that are equally frequent the smallest text.
    modes = {a: r["top"]["h"] for a, r in found.items()} | _smallest(coded, counts, {a: r["top"]["n"] for a, r in found.items() if r["top"]["some"] > 1})
    kinds = families(flat)
    return [Profile(a, kinds[a], r["records"], r["records"] - r["null"], r["distinct"], modes[a], r["top"]["n"]) for a in numbers.columns if (r := found.get(a))]


def _count_values(batches):
    """Of each attribute the values of the records at hand, and how many records hold them."""
    for table in _whole(GROUPED_ROWS)(batches):
        for i, column in enumerate(table.columns):
            values, n = np.unique(column.to_numpy(), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(values), i, np.int32)), pa.array(values), pa.array(n.astype(np.int64))], ["attr", "h", "n"])


def _smallest(coded: DataFrame, counts: DataFrame, tied: dict[str, int]) -> dict[str, int]:
    """The number of the smallest text of those that so many records hold, for each attribute."""
    once, often = [a for a, n in tied.items() if n == 1], [a for a, n in tied.items() if n > 1]
    texts: dict[str, str] = {}
    if once:
        # All values are tied.
        texts |= coded.agg(*[F.min(f"`{a}`").alias(a) for a in once]).first().asDict()
    if often:
        place = {coded.columns.index(a): i for i, a in enumerate(often)}
        most = {p: tied[often[i]] for p, i in place.items()}
        at = F.element_at(F.array(*[F.lit(place.get(p)).cast("int") for p in range(len(coded.columns))]), F.col("attr") + 1)
        tops = F.element_at(F.array(*[F.lit(most.get(p)).cast("long") for p in range(len(coded.columns))]), F.col("attr") + 1)
        wanted = settle(counts.where(F.col("n") == tops).select(at.alias("attr"), "h"), "tied")
        cells = long_form(coded.select(*[f"`{a}`" for a in often])).where("value is not null").withColumn("h", value_hash(F.col("value")))
        rows = cells.join(F.broadcast(wanted) if wanted.count() <= SENT_VALUES else wanted, ["attr", "h"])
        texts |= {often[r["attr"]]: r["value"] for r in rows.groupBy("attr").agg(F.min("value").alias("value")).collect()}
    return dict(zip(texts, _hash_numbers(counts.sparkSession, list(texts.values())), strict=True))


NULL_HASH_OF = ""


def hashed(coded: DataFrame) -> DataFrame:
    """Every canonical value as a 64-bit number, NULL as the number of the empty string (no canonical value is empty)."""
    return coded.select(*[value_hash(F.col(f"`{c}`")).alias(c) for c in coded.columns])


def written_numbers(coded: DataFrame) -> DataFrame:
    """:func:`hashed`, written, in as many parts as there are cores at least."""
    small_methods(coded.sparkSession)
    return spread(settle(hashed(coded), "numbers"), "numbers")


def with_nulls(numbers: DataFrame) -> DataFrame:
    """The numbers with NULL for NULL again: what value matching compares."""
    (none,) = _hash_numbers(numbers.sparkSession, [None])
    return numbers.select(*[F.nullif(F.col(f"`{c}`"), F.lit(none)).alias(c) for c in numbers.columns])


def _hash_numbers(spark, values: list[str | None]) -> list[int]:
    """The numbers that stand for some values."""
    if not values:
        return []
    rows = spark.range(1).select(F.array(*[value_hash(F.lit(v).cast("string")) for v in values]).alias("h")).first()
    return list(rows["h"])


def pair_counts(numbers: DataFrame, pairs: list[tuple[Profile, Profile]], batch: int = 400) -> dict[tuple[str, str], dict]:
    """Distinct pairs, and of them those at either side's mode or NULL, for each pair of attributes.

    ``numbers`` is :func:`hashed`.  A record gives (pair, a, b) for each pair of a batch; duplicates go before the shuffle, so
    that a frequent value costs one row a task.  Modes are looked up after the distinct, in literals.
    """
    out: dict[tuple[str, str], dict] = {}
    (none,) = _hash_numbers(numbers.sparkSession, [None])
    top = {p.mode: none if p.mode is None else p.mode for ab in pairs for p in ab}
    for at in range(0, len(pairs), batch):
        part = pairs[at : at + batch]
        cells = [F.struct(F.lit(i).alias("pair"), F.col(f"`{a.name}`").alias("a"), F.col(f"`{b.name}`").alias("b")) for i, (a, b) in enumerate(part)]
        distinct = numbers.select(F.explode(F.array(*cells)).alias("e")).select("e.pair", "e.a", "e.b").distinct()
        of = lambda side: F.element_at(F.array(*[F.lit(top[ab[side].mode]) for ab in part]), F.col("pair") + 1)
        flags = distinct.select("pair", (F.col("a") == of(0)).alias("ta"), (F.col("b") == of(1)).alias("tb"), (F.col("a") == none).alias("na"), (F.col("b") == none).alias("nb"))
        rows = flags.groupBy("pair").agg(
            F.count("*").alias("pairs"), F.count_if("tb").alias("m_b"), F.count_if("ta").alias("m_a"),
            F.count_if("na").alias("none_a"), F.count_if("nb").alias("none_b"),
            F.count_if(F.col("na") & F.col("tb")).alias("none_a_top_b"), F.count_if(F.col("nb") & F.col("ta")).alias("none_b_top_a"),
        )
        for r in rows.collect():
            a, b = part[r["pair"]]
            out[a.name, b.name] = r.asDict()
    return out


def _estimates(numbers: DataFrame, pairs: list[tuple[Profile, Profile]], error: float, batch: int = 400) -> dict[tuple[str, str], int]:
    """Approximate pair counts: a sketch for each pair and task is what the shuffle carries."""
    out = {}
    for at in range(0, len(pairs), batch):
        part = pairs[at : at + batch]
        cells = F.array(*[F.struct(F.lit(i).alias("pair"), F.col(f"`{a.name}`").alias("a"), F.col(f"`{b.name}`").alias("b")) for i, (a, b) in enumerate(part)])
        rows = numbers.select(F.explode(cells).alias("e")).select("e.pair", F.xxhash64("e.a", "e.b").alias("h")).groupBy("pair").agg(F.approx_count_distinct("h", error).alias("n"))
        for r in rows.collect():
            a, b = part[r["pair"]]
            out[a.name, b.name] = r["n"]
    return out


#: Rows of the sample that rules pairs out.
FALSIFYING_ROWS = 8192


def _counted(p: Profile, nulls: str) -> int:
    """The values that count on a left side: NULL is none of them with ``skip_lhs``."""
    return p.distinct - int(nulls == "skip_lhs" and p.non_null < p.records)


def not_ruled_out(numbers: DataFrame, pairs: list[tuple[Profile, Profile]], alpha: float, nulls: str = "value") -> list[tuple[Profile, Profile]]:
    """The pairs that a few rows cannot rule out for certain.

    Pairs in excess of values seen in some rows are in excess in all rows: with e of them and u values the strength is at most u / (u + e).
    With ``skip_lhs`` the NULL of a left side and its pairs count in neither.
    """
    records = max((p.records for ab in pairs for p in ab), default=0)
    if records <= 2 * FALSIFYING_ROWS:
        return pairs
    used = list(dict.fromkeys(p.name for ab in pairs for p in ab))
    # Some thousand rows of numbers: the driver counts their pairs itself.
    few = numbers.select(*[f"`{c}`" for c in used]).sample(FALSIFYING_ROWS / records, seed=5).toArrow()
    none, *_ = _hash_numbers(numbers.sparkSession, [None]) if nulls == "skip_lhs" else [None]
    codes, values, empty = {}, {}, {}
    for i, c in enumerate(used):
        x = few.column(i).to_numpy()
        found, codes[c] = np.unique(x, return_inverse=True)
        empty[c] = x == none if nulls == "skip_lhs" else np.zeros(len(x), bool)
        values[c] = len(found) - int(empty[c].any())

    def possible(x: Profile, y: Profile) -> bool:
        if x.density < y.density or (u := _counted(x, nulls)) <= 0:
            return False
        both = codes[x.name].astype(np.int64) * (len(few) + 1) + codes[y.name]
        return u / (u + len(np.unique(both[~empty[x.name]])) - values[x.name]) > alpha

    return [(a, b) for a, b in pairs if possible(a, b) or possible(b, a)]


#: Right sides that one grouping takes (a bit each), and records that a worker groups at once.
RIGHT_SIDES, GROUPED_ROWS = 60, 1 << 17
#: Records above which one value in so many of each left side is grouped first.
FIRST_RECORDS, FIRST_SHARE = 1 << 19, 16
#: Values with several partners that are sent to all executors; more are joined by shuffling.
SENT_VALUES = 200_000


def grouped_counts(numbers: DataFrame, pairs: list[tuple[Profile, Profile]], alpha: float) -> dict[tuple[str, str], dict]:
    """The numbers of :func:`pair_counts` that NULL as a value needs, without a row for each record and pair; pairs that cannot hold are left out.

    Records are grouped by the attribute with more values.  A group in which the other attribute is constant is one pair; of u values, e in
    other groups leave a strength of u / (u + e) at most.  What may still hold has few other groups: only their records are looked at pair by pair.
    Of large tables some groups, whole ones, come first: those of them that are not constant rule most pairs out by the same bound.
    """
    if pairs and pairs[0][0].records > FIRST_RECORDS:
        pairs = _left_by_some_groups(numbers, pairs, alpha)
    if not pairs:
        return {}
    parts, sides, used, top = _sides(numbers, pairs)
    # A row for each value and task, and of each value what all its rows say.
    local = numbers.select(*[f"`{c}`" for c in used]).mapInArrow(_group_rows(sides), "g int, v long, one long, w array<long>")
    held = settle(local.repartition("g", "v").sortWithinPartitions("g", "v").mapInArrow(_merge_groups(sides), "g int, j int, v long, one long, at_top long, top long"), "partners")
    seen = {(r["g"], r["j"]): r for r in held.where("j >= 0").groupBy("g", "j").agg(F.sum("v").alias("n"), F.sum("one").alias("one"), F.sum("at_top").alias("at_top"), F.sum("top").alias("top")).collect()}
    out: dict[tuple[str, str], dict] = {}
    rest: dict[int, list[int]] = {}
    for g, part in enumerate(parts):
        for j, (key, x, y) in enumerate(part):
            r = seen[g, j]
            several = r["n"] - r["one"]
            if not _may_hold(x, y, r["n"] + several, alpha):
                continue
            out[key] = {"x": x.name, "pairs": r["one"], "m_x": r["top"], "m_y": r["at_top"]}
            if several:
                rest.setdefault(g, []).append(j)
    if rest:
        # A value takes part with the attributes that may still hold and have several partners with it.
        wanted = F.element_at(F.array(*[F.lit(sum(1 << j for j in rest.get(g, ()))).cast("long") for g in range(len(parts))]), F.col("g") + 1)
        bit = lambda c, j: F.shiftright(F.col(c), j).bitwiseAND(F.lit(1)) == 1
        few = held.where("j < 0").select("g", "v", (F.col("top") == 1).alias("top"), wanted.bitwiseAND(F.bitwise_not("one")).alias("ask")).where("ask <> 0")
        sizes = {r["g"]: r["n"] for r in few.groupBy("g").agg(F.count("*").alias("n")).collect()}

        def partners(g: int) -> DataFrame:
            part, asked = parts[g], few.where(F.col("g") == g).drop("g")
            cells = F.array(*[F.when(bit("ask", j), F.struct(F.lit(g * RIGHT_SIDES + j).alias("at"), F.col(f"w{j}").alias("w"), (F.col(f"w{j}") == F.lit(top[part[j][2].mode])).alias("at_top"))) for j in rest[g]])
            rows = numbers.select(F.col(f"`{part[0][1].name}`").alias("v"), *[F.col(f"`{part[j][2].name}`").alias(f"w{j}") for j in rest[g]])
            rows = rows.join(F.broadcast(asked) if sizes[g] <= SENT_VALUES else asked, "v")
            return rows.select("v", "top", F.explode(F.array_compact(cells)).alias("e")).select("e.at", "v", "e.w", "top", "e.at_top").distinct()

        found = reduce(DataFrame.unionAll, [partners(g) for g in rest])
        for r in found.groupBy("at").agg(F.count("*").alias("n"), F.count_if("top").alias("m_x"), F.count_if("at_top").alias("m_y")).collect():
            c = out[parts[r["at"] // RIGHT_SIDES][r["at"] % RIGHT_SIDES][0]]
            c["pairs"], c["m_x"], c["m_y"] = c["pairs"] + r["n"], c["m_x"] + r["m_x"], c["m_y"] + r["m_y"]
    return {(a, b): {"pairs": c["pairs"], "m_a": c["m_x"], "m_b": c["m_y"]} if c["x"] == a else {"pairs": c["pairs"], "m_a": c["m_y"], "m_b": c["m_x"]} for (a, b), c in out.items()}


def _sides(numbers: DataFrame, pairs: list[tuple[Profile, Profile]]) -> tuple[list, list[tuple], list[str], dict]:
    """Pairs by their left side, the same as a worker needs it, the attributes in use, and the numbers of their modes."""
    by_left: dict[str, list[tuple[tuple[str, str], Profile, Profile]]] = {}
    for a, b in pairs:
        x, y = (a, b) if a.distinct >= b.distinct else (b, a)
        by_left.setdefault(x.name, []).append(((a.name, b.name), x, y))
    parts = [asked[at : at + RIGHT_SIDES] for asked in by_left.values() for at in range(0, len(asked), RIGHT_SIDES)]
    (none,) = _hash_numbers(numbers.sparkSession, [None])
    top = {p.mode: none if p.mode is None else p.mode for ab in pairs for p in ab}
    used = list(dict.fromkeys(p.name for ab in pairs for p in ab))
    at = {c: i for i, c in enumerate(used)}
    sides = [(at[part[0][1].name], [at[y.name] for _, _, y in part], top[part[0][1].mode], [top[y.mode] for _, _, y in part]) for part in parts]
    return parts, sides, used, top


def _may_hold(x: Profile, y: Profile, pairs: int, alpha: float) -> bool:
    """Whether one determines the other, if they have so many pairs at least."""
    return max(u.distinct / pairs for u, w in ((x, y), (y, x)) if u.density >= w.density) > alpha


def _left_by_some_groups(numbers: DataFrame, pairs: list[tuple[Profile, Profile]], alpha: float) -> list[tuple[Profile, Profile]]:
    """The pairs that the records of one left value in ``FIRST_SHARE`` do not rule out for certain."""
    parts, sides, used, _ = _sides(numbers, pairs)
    local = numbers.select(*[f"`{c}`" for c in used]).mapInArrow(_group_rows(sides, FIRST_SHARE), "g int, v long, one long, w array<long>")
    sums = local.repartition("g", "v").sortWithinPartitions("g", "v").mapInArrow(_merge_groups(sides), "g int, j int, v long, one long, at_top long, top long").where("j >= 0")
    several = {(r["g"], r["j"]): r["several"] for r in sums.groupBy("g", "j").agg(F.sum(F.col("v") - F.col("one")).alias("several")).collect()}
    left = {key for g, part in enumerate(parts) for j, (key, x, y) in enumerate(part) if _may_hold(x, y, x.distinct + several.get((g, j), 0), alpha)}
    return [(a, b) for a, b in pairs if (a.name, b.name) in left]


def _whole(rows: int):
    """Arrow batches put together to tables of so many rows."""

    def run(batches):
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= rows:
                yield pa.Table.from_batches(held)
                held, n = [], 0
        if n:
            yield pa.Table.from_batches(held)

    return run


def _group_rows(sides: list[tuple], share: int = 1):
    """Of each value of a left side, or of one in ``share``: with which right sides all records at hand agree, and a value of each."""
    whole = _whole(GROUPED_ROWS)

    def run(batches):
        for table in whole(batches):
            columns = [c.to_numpy() for c in table.columns]
            for g, (x, ys, _, _) in enumerate(sides):
                order = np.argsort(columns[x], kind="stable") if share == 1 else np.flatnonzero(columns[x] % share == 0)
                if share > 1:
                    order = order[np.argsort(columns[x][order], kind="stable")]
                if not len(order):
                    continue
                v = columns[x][order]
                starts = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]]))
                group = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, len(v))))
                one, w = np.zeros(len(starts), np.int64), np.empty((len(starts), len(ys)), np.int64)
                for j, y in enumerate(ys):
                    value = columns[y][order]
                    w[:, j] = value[starts]
                    one |= np.logical_and.reduceat(value == w[group, j], starts).astype(np.int64) << j
                ends = np.arange(len(starts) + 1, dtype=np.int32) * len(ys)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(starts), g, np.int32)), pa.array(v[starts]), pa.array(one), pa.ListArray.from_arrays(pa.array(ends), pa.array(w.ravel()))], ["g", "v", "one", "w"])

    return run


def _merge_groups(sides: list[tuple]):
    """Rows sorted by (g, v) to: values with several partners (j is -1; which have one), and sums for each right side (v is the number of values)."""
    names, whole = ["g", "j", "v", "one", "at_top", "top"], _whole(GROUPED_ROWS // 4)

    def batch(*columns):
        return pa.RecordBatch.from_arrays([pa.array(np.asarray(c, t)) for c, t in zip(columns, [np.int32] * 2 + [np.int64] * 4, strict=True)], names)

    def run(batches):
        sums = {}

        def merged(table):
            gs = table.column("g").to_numpy()
            for g in np.unique(gs):
                lo, hi = np.searchsorted(gs, [g, g + 1])
                part = table.slice(lo, hi - lo).combine_chunks()
                _, ys, top, tops = sides[g]
                v, one = part.column("v").to_numpy(), part.column("one").to_numpy()
                w = pa.concat_arrays(part.column("w").chunks).flatten().to_numpy().reshape(len(v), len(ys))
                starts = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]]))
                group = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, len(v))))
                bits = (np.bitwise_and.reduceat(one, starts)[:, None] >> np.arange(len(ys)) & 1).astype(bool)
                single = bits & np.logical_and.reduceat(w == w[starts][group], starts, axis=0)
                at_top, most = single & (w[starts] == np.array(tops, np.int64)), v[starts] == top
                add = np.array([np.full(len(ys), len(starts)), single.sum(0), at_top.sum(0), single[most].sum(0)])
                sums[int(g)] = sums.get(int(g), 0) + add
                open_ = ~single.all(1)
                n = int(open_.sum())
                yield batch(np.full(n, g), np.full(n, -1), v[starts][open_], (single[open_].astype(np.int64) << np.arange(len(ys))).sum(1), np.zeros(n), most[open_])

        kept = None
        for table in whole(batches):
            table = table if kept is None else pa.concat_tables([kept, table])
            # The last value's rows may go on in the next batch.
            g, v = table.column("g").to_numpy(), table.column("v").to_numpy()
            other = np.flatnonzero((g != g[-1]) | (v != v[-1]))
            last = int(other[-1]) + 1 if len(other) else 0
            yield from merged(table.slice(0, last))
            kept = table.slice(last)
        if kept is not None:
            yield from merged(kept)
        for g, (n, single, at_top, most) in sums.items():
            yield batch(np.full(len(n), g), np.arange(len(n)), n, single, at_top, most)

    return run


def _edges(a: Profile, b: Profile, c: dict, nulls: str) -> list[Edge]:
    if nulls == "value":
        return [Edge(a.name, b.name, a.distinct, c["pairs"], c["m_b"], a.density, b.density), Edge(b.name, a.name, b.distinct, c["pairs"], c["m_a"], b.density, a.density)]
    one, two = int(a.non_null < a.records), int(b.non_null < b.records)
    return [
        Edge(a.name, b.name, a.distinct - one, c["pairs"] - c["none_a"], c["m_b"] - c["none_a_top_b"], a.density, b.density),
        Edge(b.name, a.name, b.distinct - two, c["pairs"] - c["none_b"], c["m_a"] - c["none_b_top_a"], b.density, a.density),
    ]


def _unique_counts(a: Profile, b: Profile) -> dict | None:
    """Counts of a pair with a unique attribute, from the profile alone: each record is a pair of its own."""
    if not (a.unique or b.unique):
        return None
    null_a, null_b = a.records - a.non_null, b.records - b.non_null
    if a.mode is None and b.unique or b.mode is None and a.unique:
        top_unknown = True
    else:
        top_unknown = False
    if null_a and null_b or top_unknown and (null_a or null_b):
        return None  # where both are NULL must be counted
    return {"pairs": a.records, "m_b": b.mode_count, "m_a": a.mode_count, "none_a": null_a, "none_b": null_b, "none_a_top_b": 0, "none_b_top_a": 0} if not (null_a or null_b) else None


def test_all(numbers: DataFrame, profile: list[Profile], alpha: float, nulls: str = "value", prune: bool = True, prefilter: str | None = None, margin: float = 0.05, enumeration: str = "all", formula: str = "discounted", batch: int = 400) -> list[Edge]:
    """Every direction that the counts are known for; with ``prune`` those that the profile already rejects are left out."""
    usable = [p for p in profile if p.distinct > 1 and p.family != "o"]
    # At most so many values of y, and so many pairs with them, are in rows where x is NULL, which skip_lhs leaves out.
    skipped = lambda x, y: min(y.distinct, x.records - x.non_null) if nulls == "skip_lhs" else 0
    wanted, free = [], {}
    for a, b in combinations(usable, 2):
        possible = [x for x, y in ((a, b), (b, a)) if x.density >= y.density and _counted(x, nulls) > alpha * (y.distinct - skipped(x, y))]
        if prune and not possible:
            continue
        if prune and (known := _unique_counts(a, b)):
            free[a.name, b.name] = known
        else:
            wanted.append((a, b))
    if prune and wanted:
        wanted = not_ruled_out(numbers, wanted, alpha, nulls=nulls)
    if prefilter == "hll" and wanted:
        guess = _estimates(numbers, wanted, 0.01)
        wanted = [(a, b) for a, b in wanted if any(_counted(x, nulls) > alpha * (guess[a.name, b.name] * (1 - margin) - skipped(x, y)) for x, y in ((a, b), (b, a)))]
    edges: list[Edge] = []
    for a, b in combinations(usable, 2):
        if (a.name, b.name) in free:
            edges += _edges(a, b, free[a.name, b.name], nulls)
    if enumeration == "all":
        # Without pruning every direction is reported, so all pairs are counted to the end.
        counts = grouped_counts(numbers, wanted, alpha) if prune and nulls == "value" else pair_counts(numbers, wanted, batch)
        for a, b in (w for w in wanted if (w[0].name, w[1].name) in counts):
            edges += _edges(a, b, counts[a.name, b.name], nulls)
        return edges
    # Level by level, from attributes with many values to those with few: what two found edges imply is not tested.
    by_name = {p.name: p for p in usable}
    holds = {(e.lhs, e.rhs) for e in edges if not e.verdict(alpha, formula)}
    order = sorted(wanted, key=lambda ab: (-max(ab[0].distinct, ab[1].distinct), -min(ab[0].distinct, ab[1].distinct), ab[0].name, ab[1].name))
    step = max(1, min(batch, len(order) // 8 or 1))
    for at in range(0, len(order), step):
        ask = []
        for a, b in order[at : at + step]:
            x, y = (a, b) if a.distinct >= b.distinct else (b, a)
            via = x.distinct > y.distinct and any((x.name, c) in holds and (c, y.name) in holds for c in by_name)
            if via and x.density >= y.density:
                edges.append(Edge(x.name, y.name, x.distinct, x.distinct, 0, x.density, y.density, True))
                holds.add((x.name, y.name))
            else:
                ask.append((a, b))
        counts = pair_counts(numbers, ask, batch)
        for a, b in ask:
            new = _edges(a, b, counts[a.name, b.name], nulls)
            edges += new
            holds |= {(e.lhs, e.rhs) for e in new if not e.verdict(alpha, formula)}
    return edges


test_all.__test__ = False


def mine(flat: DataFrame, alpha: float = 0.99, formula: str = "discounted", nulls: str = "value", enumeration: str = "all", prefilter: str | None = None, margin: float = 0.05, sample=None, inclusive: bool = False, max_uniqueness: float | None = None, prune: bool = True, coded: DataFrame | None = None, numbers: DataFrame | None = None, counts: DataFrame | None = None) -> tuple[list[Profile], list[Edge]]:
    """Profile and tested directions of a flat table; see :func:`accepted` for those that hold.

    ``max_uniqueness`` leaves out attributes of numbers with a fraction (measures) whose share of distinct values is above it.
    """
    coded = encoded(flat) if coded is None else coded
    if sample is not None:
        coded = sample.rows(coded)
    # Written once: the profile and every batch of pairs read numbers instead of flattening the records again.
    if numbers is None or sample is not None:
        numbers, counts = written_numbers(coded), None
    profile = collect_profile(flat, coded, numbers, counts)
    if max_uniqueness is not None:
        kinds = dict(flat.dtypes)
        profile = [p for p in profile if not (kinds[p.name] in ("double", "float") and p.records and p.distinct / p.records > max_uniqueness)]
    floor = min(alpha, 1 - 1e-12)
    usable = [p.name for p in profile if p.distinct > 1 and p.family != "o"]
    if len(usable) < 2:
        return profile, []
    return profile, test_all(numbers, profile, floor if not inclusive else alpha - 1e-12, nulls, prune, prefilter, margin, enumeration, formula)


def accepted(edges: list[Edge], alpha: float = 0.99, formula: str = "discounted", inclusive: bool = False) -> list[Edge]:
    return [e for e in edges if not e.verdict(alpha, formula, inclusive)]


def strength_table(flat: DataFrame, alpha: float = 0.99, **options) -> DataFrame:
    """All directions with their strengths, both formulas, and the verdict."""
    formula = options.get("formula", "discounted")
    _, edges = mine(flat, alpha, **options)
    rows = [
        (e.lhs, e.rhs, e.uniq, e.pairs, e.m, e.strength(formula), e.plain, e.density_l, e.density_r, not e.verdict(alpha, formula), not e.verdict(alpha, "plain"), e.inferred, e.verdict(alpha, formula))
        for e in sorted(edges, key=lambda e: (e.lhs, e.rhs))
    ]
    return flat.sparkSession.createDataFrame(rows, COLUMNS)


def mine_pairs(flat: DataFrame, alpha: float = 0.99, beam: int | None = None) -> DataFrame:
    """Dependencies on two attributes together, tried only for attributes that no single one determines (an extension, off by default).

    lhs1, lhs2, rhs, strength.  Left out are only cases that cannot hold: a left side sparser than the right, or with too few values
    even if all combinations occur.  ``beam`` forms left sides of so many attributes only, those with most distinct values.
    """
    coded = encoded(flat)
    profile, edges = mine(flat, alpha, coded=coded)
    covered = {e.rhs for e in accepted(edges, alpha)}
    usable = [p for p in profile if p.distinct > 1 and not p.unique]
    open_ = [p for p in usable if p.name not in covered]
    left = sorted(combinations(sorted(usable, key=lambda p: (-p.distinct, p.name))[:beam], 2), key=lambda ab: (ab[0].name, ab[1].name))
    cases = [(a, b, c) for a, b in left for c in open_ if c.name not in (a.name, b.name) and min(a.density, b.density) >= c.density and a.distinct * b.distinct > alpha * c.distinct]
    spark, out = flat.sparkSession, []
    for at in range(0, len(cases), 200):
        part = cases[at : at + 200]
        h = lambda *ps: F.xxhash64(*[F.coalesce(F.col(f"`{p.name}`"), F.lit("")) for p in ps])
        cells = [F.struct(F.lit(i).alias("i"), h(a, b).alias("l"), h(c).alias("r"), (F.col(f"`{c.name}`").isNull() if c.mode is None else value_hash(F.col(f"`{c.name}`")) == c.mode).alias("top")) for i, (a, b, c) in enumerate(part)]
        rows = coded.select(F.explode(F.array(*cells)).alias("e")).select("e.*").distinct()
        per = rows.groupBy("i", "l").agg(F.count("*").alias("n"), F.count_if("top").alias("t")).groupBy("i").agg(F.count("*").alias("u"), F.sum("n").alias("p"), F.sum("t").alias("m"))
        for r in per.collect():
            a, b, c = part[r["i"]]
            if r["p"] > r["m"] and r["u"] < a.records and (s := (r["u"] - r["m"]) / (r["p"] - r["m"])) > alpha and min(a.density, b.density) >= c.density:
                out.append((a.name, b.name, c.name, s))
    return spark.createDataFrame(out, "lhs1 string, lhs2 string, rhs string, strength double")
