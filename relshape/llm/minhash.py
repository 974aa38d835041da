"""Jaccard join on word n-grams: a MinHash LSH forest with adaptive prefix depth proposes, exact verification decides.

Each document's set of shingles (five words in a row, lower case) gives ``trees`` labels of ``deep`` MinHash values of 16 bits;
a tree is the prefix trie of its labels.  The walk starts at full depth: documents that share a whole label in some tree are
compared.  The similarities of the links found so far tell what the walk has missed: a link of similarity s is found at depth d
with probability 1 - (1 - s^d)^trees, so each found one stands for the inverse of that.  While this estimate of the recall is
below ``target`` (or fewer than 1 / (1 - target) links were seen, too few to tell), matched prefixes are shortened by one value and the
pairs that are new at that depth are compared; at the latest the walk ends where even a pair at the threshold is found with
probability ``target`` (``prefix_depth``).

Everything goes by the digest of the set: documents with the same set form a class, and one text of each class is compared.
A bucket (prefix) with the same members as one of an earlier tree or step is the same work and goes.  Buckets are dealt out in
blocks of bounded weight; two blocks meet in one task, which counts each linked pair in the first tree of the first step that
both share only, so nothing is counted twice.  Tasks return a count of links for each class and a spanning forest of the
links, never the pairs: what is sent grows with the documents, also where thousands are alike.

Large buckets do not cost the square of their size where their texts are close: Jaccard distance is a metric, so sets within
half the allowed distance of one pivot are all linked with one another.  They make a clique, whose links are counted by adding up.

Result: key, class_id (smallest key of the documents connected by links), n_links (other documents whose Jaccard similarity
is at least the threshold), rep (smallest key with the same set of shingles), copies (documents with that set), stays (true in one
row of each class), text_hash (xxhash64 of the text that stands for the row's set), depth and recall (where the walk ended, and its estimate there).

Edge cases: a null or empty text, or one without a word, has no shingle and no link (class of its own); a text of fewer
than five words is one shingle; rows without id go by the hash of their text; a document is a pair of id and set: repeated rows
are one document and give one result row, an id with texts of two sets gives two documents; extra columns are ignored.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .blocks import column, sorted_groups
from .common import durable, give_back, map_texts, read, row_key, text_or_empty
from .components import connected_components

SHINGLE, THRESHOLD, TREES, DEEP, TARGET = 5, 0.8, 24, 8, 0.999
#: Documents and shingles that a block of a bucket holds at most (but for one long document).
BLOCK_DOCS, BLOCK_SHINGLES = 512, 600_000
#: Members from which a bucket's cliques are looked for.
HOT = 1024
#: Rows of cliques up to which their totals are broadcast.
FEW = 100_000
#: Bins of similarity in which found links are counted.
BINS = 64
WORDS = re.compile(r"\w+").findall
MASK = (1 << 64) - 1


def prefix_depth(trees: int = TREES, deep: int = DEEP, threshold: float = THRESHOLD, target: float = TARGET) -> int:
    """The longest prefix with which a pair at the threshold meets in some tree with the target probability."""
    for depth in range(deep, 0, -1):
        if 1 - (1 - threshold**depth) ** trees >= target:
            return depth
    return 1


class _Hashes(dict):
    def __missing__(self, word):
        h = xxhash.xxh3_64_intdigest(word)
        if len(self) < 60_000:
            self[word] = h
        return h


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Shingler:
    """Texts to sorted sets of 64-bit shingle hashes."""

    def __init__(self, size: int = SHINGLE):
        self.size = size
        self.hashes = _Hashes()
        self.factors = [np.uint64(pow(0x9E3779B97F4A7C15, k + 1, 1 << 64)) for k in range(size)]

    def __call__(self, text: str) -> np.ndarray:
        words = WORDS(text.lower())
        n = len(words)
        if not n:
            return np.empty(0, np.uint64)
        h = np.fromiter(map(self.hashes.__getitem__, words), np.uint64, n)
        size = min(self.size, n)
        out = np.full(n - size + 1, np.uint64(size))
        for k in range(size):
            out = _mix(out + h[k : n - size + 1 + k] * self.factors[k])
        return np.unique(out)


class Labels:
    """MinHash labels of a set, a row of ``deep`` values for each tree."""

    def __init__(self, trees: int = TREES, deep: int = DEEP, seed: int = 11):
        self.shape = trees, deep
        rng = np.random.default_rng(seed)
        self.a = (rng.integers(0, 1 << 32, trees * deep, dtype=np.uint64) | np.uint64(1)).astype(np.uint32)
        self.b = rng.integers(0, 1 << 32, trees * deep, dtype=np.uint64).astype(np.uint32)

    def values(self, shingles: np.ndarray) -> np.ndarray:
        a, b = self.a, self.b
        out = np.full(len(a), np.uint32(0xFFFFFFFF))
        low, high = shingles.astype(np.uint32), (shingles >> np.uint64(32)).astype(np.uint32)
        for at in range(0, len(shingles), 2048):
            x = low[at : at + 2048, None] * a + (high[at : at + 2048, None] ^ b)
            x = (x ^ (x >> np.uint32(15))) * np.uint32(0x2C1B3C6D)
            out = np.minimum(out, x.min(axis=0))
        return out.reshape(self.shape)

    def packed(self, shingles: np.ndarray) -> bytes:
        """All labels, 16 bits a value, big-endian: their order as bytes is that of the tries."""
        return (self.values(shingles) & np.uint32(0xFFFF)).astype(">u2").tobytes()


def found_with(similarity, depth: int, trees: int):
    """Probability that a pair shares a prefix of that depth in some tree."""
    return 1 - (1 - similarity**depth) ** trees


@dataclass
class Walk:
    """How far the prefixes were shortened: by depth, the links seen so far in bins of similarity, and the estimated recall."""

    threshold: float
    trees: int
    target: float
    floor: int
    seen: np.ndarray = field(default_factory=lambda: np.zeros(BINS, np.int64))
    steps: list[tuple[int, int, float]] = field(default_factory=list)

    def add(self, depth: int, new: np.ndarray) -> bool:
        """Notes the links of a step; true if the walk may end."""
        self.seen += new
        # The lower edge of each bin: the estimate errs to the careful side.
        similarity = self.threshold + (1 - self.threshold) * np.arange(BINS) / BINS
        total = int(self.seen.sum())
        recall = float(total / (self.seen / found_with(similarity, depth, self.trees)).sum()) if total else float(found_with(self.threshold, depth, self.trees))
        self.steps.append((depth, total, recall))
        return depth <= self.floor or (recall >= self.target and total * (1 - self.target) >= 1)

    @property
    def depth(self) -> int:
        return self.steps[-1][0]

    @property
    def recall(self) -> float:
        return self.steps[-1][2]


def signatures(docs: DataFrame, trees: int, deep: int, shingle: int) -> DataFrame:
    """doc_id, h (hash of the text), fp (digest of the set; null where empty), n (its size), labels (of all trees)."""

    def make():
        shingler, labels = Shingler(shingle), Labels(trees, deep)

        def work(ids, texts, hashes):
            sets = [shingler(t) for t in texts]
            fp = [xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None for s in sets]
            return ids, hashes, fp, [len(s) for s in sets], [labels.packed(s) if len(s) else None for s in sets]

        return work

    return map_texts(docs, make, "doc_id long, h long, fp binary, n long, labels binary", keep=("h",))


def links_within(sets: list[np.ndarray], wanted: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Of the wanted pairs (boolean matrix), those whose Jaccard similarity reaches the threshold, and how many of them in each bin of similarity."""
    sizes = np.array([len(s) for s in sets], np.int64)
    rows, cols = np.nonzero(wanted)
    # Sets whose sizes differ too much cannot be similar enough.
    small, large = np.minimum(sizes[rows], sizes[cols]), np.maximum(sizes[rows], sizes[cols])
    fit = small >= threshold * large - 1e-9
    rows, cols = rows[fit], cols[fit]
    out = np.zeros_like(wanted)

    def decided(both):
        union = sizes[rows] + sizes[cols] - both
        linked = both >= threshold * union - 1e-6
        out[rows, cols] = linked
        place = ((both[linked] / union[linked] - threshold) / (1 - threshold) * BINS).astype(np.int64) if threshold < 1 else np.zeros(int(linked.sum()), np.int64)
        return out, np.bincount(np.clip(place, 0, BINS - 1), minlength=BINS)

    if len(rows) <= 24:
        return decided(np.array([len(np.intersect1d(sets[i], sets[j], assume_unique=True)) for i, j in zip(rows, cols, strict=True)], np.int64))
    used = np.unique(np.concatenate([rows, cols]))
    flat = np.concatenate([sets[i] for i in used])
    owner = np.repeat(np.arange(len(used)), sizes[used])
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    code = np.cumsum(np.concatenate(([0], flat[1:] != flat[:-1])))
    shared = np.bincount(code)[code] > 1
    code, owner = np.unique(code[shared], return_inverse=True)[1] if shared.any() else code[:0], owner[shared]
    both = np.zeros((len(used), len(used)), np.float32)
    total = int(code[-1]) + 1 if len(code) else 0
    for at in range(0, total, 2048):
        lo, hi = np.searchsorted(code, [at, at + 2048])
        cell = np.zeros((len(used), min(2048, total - at)), np.float32)
        cell[owner[lo:hi], code[lo:hi] - at] = 1
        both += cell @ cell.T
    place = np.full(len(sets), -1)
    place[used] = np.arange(len(used))
    return decided(both[place[rows], place[cols]].astype(np.int64))


def _prefixes(label: np.ndarray, depth: int) -> np.ndarray:
    """One 64-bit number for each document's prefix in each tree."""
    h = np.zeros(label.shape[:2], np.uint64)
    for k in range(depth):
        h = _mix(h * np.uint64(0x9E3779B97F4A7C15) + label[:, :, k].astype(np.uint64) + np.uint64(1))
    return h


def _first_meeting(label: np.ndarray, tree: int, depth: int, deep: int) -> np.ndarray:
    """Pairs that share a prefix in this tree, in no tree before, and none of one value more in any tree."""
    p = _prefixes(label, depth)
    out = p[:, None, tree] == p[None, :, tree]
    longer = _prefixes(label, depth + 1) if depth < deep else None
    if len(p) <= 64:
        out &= ~(p[:, None, :tree] == p[None, :, :tree]).any(-1)
        if longer is not None:
            out &= ~(longer[:, None] == longer[None]).any(-1)
        return out
    for t in range(p.shape[1]):
        if t < tree:
            out &= p[:, None, t] != p[None, :, t]
        elif longer is not None:
            out &= longer[:, None, t] != longer[None, :, t]
    return out


LINKS = "node binary, links long, root binary, seen array<long>"
_LINKS = pa.schema([("node", pa.binary()), ("links", pa.int64()), ("root", pa.binary()), ("seen", pa.list_(pa.int64()))])


def _verify(shingle: int, trees: int, deep: int, depth: int, threshold: float):
    """Links of each pair of blocks that share a prefix of ``depth`` values and none of one value more: counts and forest edges of the
    classes, and for each task one row with the links in bins of similarity."""

    def run(batches):
        shingler, total = Shingler(shingle), np.zeros(BINS, np.int64)
        for (bucket, one, two), pieces in sorted_groups(batches, ["bucket", "one", "two"]):
            tree = bucket >> _shift(trees)
            node = column(pieces, "node").to_pylist()
            block = column(pieces, "block").to_numpy(zero_copy_only=False)
            weight = column(pieces, "copies").to_numpy(zero_copy_only=False)
            label = np.stack([np.frombuffer(x, ">u2").reshape(trees, deep) for x in column(pieces, "labels").to_pylist()])
            wanted = np.triu(np.ones((len(node), len(node)), bool), 1) if one == two else block[:, None] < block[None, :]
            clique = column(pieces, "clique").to_pylist()
            if any(clique):
                number = {c: i for i, c in enumerate({c for c in clique if c})}
                mine = np.array([number.get(c, -1 - i) for i, c in enumerate(clique)])
                wanted &= mine[:, None] != mine[None, :]
            wanted &= _first_meeting(label, tree, depth, deep)
            if not wanted.any():
                continue
            sets = [shingler(t) for t in column(pieces, "text").to_pylist()]
            linked, seen = links_within(sets, wanted, threshold)
            total += seen
            if not linked.any():
                continue
            linked |= linked.T
            count = linked @ weight
            hit = np.nonzero(count)[0]
            # A spanning forest: each connected part is tied to its smallest node.
            part = np.arange(len(node))
            known = np.zeros(len(node), bool)
            for start in sorted(range(len(node)), key=node.__getitem__):
                if known[start] or not count[start]:
                    continue
                known[start], front = True, [start]
                while front:
                    i = front.pop()
                    new = np.nonzero(linked[i] & ~known)[0]
                    known[new] = True
                    part[new] = start
                    front.extend(new)
            yield pa.RecordBatch.from_arrays(
                [pa.array([node[i] for i in hit], pa.binary()), pa.array(count[hit].astype(np.int64)), pa.array([node[part[i]] for i in hit], pa.binary()), pa.nulls(len(hit), pa.list_(pa.int64()))], schema=_LINKS
            )
        if total.any():
            yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.binary()), pa.nulls(1, pa.int64()), pa.nulls(1, pa.binary()), pa.array([total.tolist()], pa.list_(pa.int64()))], schema=_LINKS)
        del shingler
        give_back()

    return run


def _near_pivot(shingle: int, distance: float):
    """node, pivot of the members whose distance from the pivot of their part (its first row) is small enough."""
    schema = pa.schema([("node", pa.binary()), ("pivot", pa.binary())])

    def run(batches):
        shingler = Shingler(shingle)
        now, center = None, None
        for batch in batches:
            close = []
            for node, pivot, part, text in zip(*(batch.column(c).to_pylist() for c in ("node", "pivot", "part", "text")), strict=True):
                s = shingler(text)
                if (pivot, part) != now:
                    now, center = (pivot, part), s  # the pivot's own row comes first
                    if part == 0:
                        close.append((node, pivot))
                elif node != pivot:
                    both = len(np.intersect1d(s, center, assume_unique=True))
                    if 1 - both / (len(s) + len(center) - both) <= distance:
                        close.append((node, pivot))
            yield pa.RecordBatch.from_arrays([pa.array([c[i] for c in close], pa.binary()) for i in (0, 1)], schema=schema)
        del shingler
        give_back()

    return run


SIGN = -(1 << 63)


def _node(key: Column, fp: Column) -> Column:
    """Key and digest of the set as bytes, in order of the key."""
    return F.concat(F.unhex(F.lpad(F.hex(key.bitwiseXOR(F.lit(SIGN))), 16, "0")), fp)


def _key(node: Column) -> Column:
    return F.conv(F.hex(F.substring(node, 1, 8)), 16, -10).cast("long").bitwiseXOR(F.lit(SIGN))


def _shift(trees: int) -> int:
    """Bits of a bucket's number below the tree's: numbers of an earlier tree are smaller, and no number is negative."""
    return 63 - max(trees - 1, 1).bit_length()


def _members(rows: DataFrame, depth: int, trees: int, deep: int, *kept: str) -> DataFrame:
    """A row for each tree: the bucket is the tree's number and the hash of the label's prefix.  (Prefixes whose hashes meet cost work only: labels decide.)"""
    shift = _shift(trees)
    cut = F.substring("labels", F.col("tree") * (2 * deep) + 1, F.lit(2 * depth))
    bucket = F.shiftleft(F.col("tree").cast("long"), shift) + F.shiftrightunsigned(F.xxhash64(cut), 64 - shift)
    return rows.select("node", *kept, "labels", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree")).select("node", *kept, bucket.alias("bucket"))


def _cliques(live: DataFrame, member: DataFrame, shingle: int, threshold: float) -> DataFrame:
    """node, pivot: members of large buckets that lie so near a pivot that all with the same pivot are linked."""
    hot = durable(member.groupBy("bucket").count().where(F.col("count") > HOT).select("bucket"), "minhash-hot")
    if not hot.take(1):
        return live.select("node", F.col("node").alias("pivot")).where("false")
    inside = member.join(hot, "bucket")
    pivots = inside.groupBy("bucket").agg(F.min("node").alias("pivot"))
    pairs = durable(inside.join(pivots, "bucket").select("node", "pivot").distinct(), "minhash-pivots")
    sizes = pairs.groupBy("pivot").agg(F.ceil(F.count("*") / HOT).cast("int").alias("parts"))
    few = sizes.count() <= FEW
    dealt = pairs.join(F.broadcast(sizes) if few else sizes, "pivot").select("node", "pivot", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int").alias("part"), F.lit(1).alias("role"))
    # The pivot goes to each of its parts.
    centers = sizes.select(F.col("pivot").alias("node"), "pivot", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(0).alias("role"))
    texts = dealt.unionByName(centers).hint("merge").join(live.select("node", "text"), "node")
    ordered = texts.repartition("pivot", "part").sortWithinPartitions("pivot", "part", "role")
    near = ordered.select("node", "pivot", "part", "text").mapInArrow(_near_pivot(shingle, (1 - threshold) / 2), "node binary, pivot binary")
    return durable(near.groupBy("node").agg(F.min("pivot").alias("pivot")), "minhash-cliques")


def _step(live: DataFrame, cliques: bool, done: DataFrame | None, depth: int, trees: int, deep: int, shingle: int, threshold: float) -> tuple[DataFrame, DataFrame]:
    """Links that are new at a depth, and the buckets compared so far."""
    member = _members(live, depth, trees, deep, "n", "copies", *(["clique"] if cliques else []))
    sums = [
        F.count("*").alias("docs"),
        F.sum("n").alias("shingles"),
        F.sum(F.shiftright(F.xxhash64("node"), 24)).alias("m1"),
        F.sum(F.shiftright(F.xxhash64("node", F.lit(1)), 24)).alias("m2"),
    ]
    mark = ["docs", "shingles", "m1", "m2"]
    if cliques:
        # Members of the main clique of a bucket are compared with the others only.
        main = F.max(F.when(F.col("clique").isNotNull(), F.struct("docs", "shingles", "clique")))
        size = member.groupBy("bucket", "clique").agg(*sums).groupBy("bucket").agg(*[F.sum(c).alias(c) for c in mark], main.alias("_m"))
        zero = F.lit(0).cast("long")
        size = size.select("bucket", *mark, F.coalesce("_m.docs", zero).alias("ours"), F.coalesce("_m.shingles", zero).alias("weight"), F.col("_m.clique").alias("main"))
        size = size.where((F.col("docs") > 1) & (F.col("docs") > F.col("ours")))
    else:
        size = member.groupBy("bucket").agg(*sums).where("docs > 1")
    if done is not None:
        size = size.join(done, mark, "left_anti")
    # Of equal buckets the first tree's, which is the smallest number.
    size = durable(size, "minhash-buckets")
    first = size.groupBy(*mark).agg(F.min("bucket").alias("bucket"))
    if cliques:
        first = first.join(size.drop(*mark), "bucket")
    else:
        first = first.withColumns({"ours": F.lit(0), "weight": F.lit(0), "main": F.lit(None).cast("binary")})
        member = member.withColumn("clique", F.lit(None).cast("binary"))

    def blocks(docs: Column, shingles: Column) -> Column:
        return F.least(F.greatest(F.ceil(docs / BLOCK_DOCS), F.ceil(shingles / BLOCK_SHINGLES)), docs).cast("int")

    buckets = first.select(
        "bucket", "main", blocks(F.col("ours"), F.col("weight")).alias("ours"), blocks(F.col("docs") - F.col("ours"), F.col("shingles") - F.col("weight")).alias("others")
    )
    placed = member.select("node", "copies", "clique", "bucket").join(buckets, "bucket")
    inside = F.coalesce(F.col("clique") == F.col("main"), F.lit(False))
    h = F.xxhash64("node", "bucket")
    placed = placed.withColumn("block", F.when(inside, F.pmod(h, F.col("ours"))).otherwise(F.col("ours") + F.pmod(h, F.col("others"))).cast("int"))
    every = F.sequence(F.when(inside, F.col("ours")).otherwise(F.lit(0)), F.col("ours") + F.col("others") - 1)
    meets = placed.select("node", "copies", "clique", "bucket", "block", F.explode(every).alias("_o"))
    meets = meets.select("node", "copies", "clique", "bucket", "block", F.least("block", "_o").alias("one"), F.greatest("block", "_o").alias("two"))
    # Texts are joined by one plan at every size: members grow with the corpus and are never broadcast.
    dealt = meets.hint("merge").join(live.select("node", "labels", "text"), "node").repartition("bucket", "one", "two").sortWithinPartitions("bucket", "one", "two", "node")
    found = durable(dealt.mapInArrow(_verify(shingle, trees, deep, depth, threshold), LINKS), "minhash-links")
    marks = size.select(*mark)
    return found, marks if done is None else done.unionByName(marks)


def jaccard_classes(docs: DataFrame, threshold: float = THRESHOLD, shingle: int = SHINGLE, trees: int = TREES, deep: int = DEEP, target: float = TARGET, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """One row for each document: key, class_id, n_links, rep, copies, stays, text_hash, depth, recall."""
    keyed = docs.select(row_key(id_column, text_column).alias("doc_id"), text_or_empty(text_column).alias("text")).withColumn("h", F.xxhash64("text"))
    sig = durable(signatures(keyed, trees, deep, shingle), "minhash-signatures")
    # Texts without a word stand for themselves; of the others a class has one text, that of its smallest key.
    who = durable(sig.select("doc_id", "fp", F.when(F.col("fp").isNull(), F.col("h")).alias("h")).distinct(), "minhash-documents")
    copies = who.where("fp is not null").groupBy("fp").agg(F.count("*").alias("copies"))
    picked = sig.where("fp is not null").groupBy("fp").agg(F.min(F.struct("doc_id", "h")).alias("p"), F.first("n").alias("n"), F.first("labels").alias("labels"))
    classes = picked.join(copies, "fp").select(_node(F.col("p.doc_id"), F.col("fp")).alias("node"), "fp", F.col("p.doc_id").alias("rep"), "p.h", "n", "copies", "labels")
    classes = durable(classes, "minhash-classes")

    floor = min(prefix_depth(trees, deep, threshold, target), deep)
    member = _members(classes, floor, trees, deep)
    shared = member.groupBy("bucket").agg(F.count("*").alias("docs")).where("docs > 1").select("bucket")
    alive = member.join(shared, "bucket", "left_semi").select("node").distinct()
    needed = classes.join(alive, "node").select("node", "rep", "h", "n", "copies", "labels")
    texts = keyed.withColumnRenamed("doc_id", "rep")
    if sig.groupBy("doc_id", "h").count().where("count > 1").take(1):
        # One of repeated rows: their texts are equal, and tasks keep one each before the shuffle.
        texts = texts.groupBy("rep", "h").agg(F.first("text").alias("text"))
    live = durable(needed.hint("merge").join(texts, ["rep", "h"]).select("node", "n", "copies", "labels", "text"), "minhash-live")

    cliques = _cliques(live, _members(live, floor, trees, deep), shingle, threshold)
    has_cliques = bool(cliques.take(1))
    if has_cliques:
        live = durable(live.hint("merge").join(cliques.withColumnRenamed("pivot", "clique"), "node", "left"), "minhash-live")
    else:
        live = live.withColumn("clique", F.lit(None).cast("binary"))
    totals = live.where("clique is not null").groupBy("clique").agg(F.sum("copies").alias("total"))
    walk, done, found = Walk(threshold, trees, target, floor), None, None
    for depth in range(deep, floor - 1, -1):
        links, done = _step(live, has_cliques, done, depth, trees, deep, shingle, threshold)
        found = links if found is None else found.unionByName(links)
        new = np.zeros(BINS, np.int64)
        for r in links.select(F.posexplode("seen").alias("bin", "n")).groupBy("bin").agg(F.sum("n").alias("n")).collect():  # BINS rows
            new[r["bin"]] = r["n"]
        if walk.add(depth, new):
            break
    found = found.where("node is not null")

    links = found.groupBy("node").agg(F.sum("links").alias("links"))
    edges = found.select(F.col("node").alias("a"), F.col("root").alias("b")).unionByName(cliques.select(F.col("node").alias("a"), F.col("pivot").alias("b")))
    parts = connected_components(edges).select("node", "component")
    few = totals.count() <= FEW
    inside = cliques.withColumnRenamed("pivot", "clique").join(F.broadcast(totals) if few else totals, "clique").select("node", "total")
    info = classes.select("node", "fp", "rep", "h", "copies").join(links, "node", "left").join(parts, "node", "left").join(inside, "node", "left")
    # Others of the set, links counted in blocks, and links within the clique (the set's own documents are in its total).
    n_links = F.col("copies") - 1 + F.coalesce("links", F.lit(0)) + F.coalesce(F.col("total") - F.col("copies"), F.lit(0))
    root = F.coalesce("component", "node")
    info = info.select("fp", "rep", F.col("h").alias("_h"), "copies", _key(root).alias("class_id"), (root == F.col("node")).alias("head"), n_links.alias("n_links"))
    joined = who.join(info, "fp", "left")
    own = F.col("fp").isNull()
    return joined.select(
        F.col("doc_id").alias("key"),
        F.coalesce("class_id", "doc_id").alias("class_id"),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        F.coalesce("rep", "doc_id").alias("rep"),
        F.coalesce("copies", F.lit(1)).cast("long").alias("copies"),
        (own | (F.col("head") & (F.col("doc_id") == F.col("rep")))).alias("stays"),
        F.coalesce("_h", "h").alias("text_hash"),
        F.lit(walk.depth).alias("depth"),
        F.lit(walk.recall).alias("recall"),
    )


def op1_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Class and number of links of each document."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return jaccard_classes(docs).select(F.col("key").alias("doc_id"), "class_id", "n_links", "rep", "copies", "depth", "recall")
