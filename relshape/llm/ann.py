"""Nearest neighbours by inner product: a forest of random-projection trees, one priority queue over all of them, exact reranking.

Equal vectors form a class: only classes are indexed and searched, with the smallest ``k + 1`` ids of each as members (more
cannot enter a list of ``k`` that leaves out the query itself), so a vector that fills a third of the table is one entry.
Every tree halves a bounded sample of classes at the median of a random projection, level by level, to leaves of about ``leaf`` classes;
every class is routed to one leaf of each tree.  A query searches best first: one priority queue holds nodes of all trees, ordered by how far
the query lies on the wrong side of the planes above them; the nearest node is taken out, a leaf is searched, a branch puts its two
children back, until as many leaves are searched as the forest asks for.  How many, is measured: on the sample, against brute force, the
least number that reaches ``target`` recall.

Leaves of one tree are dealt out in groups (subtrees of about ``BLOCK`` classes, larger ones in blocks of that size), to which a query goes once with the list of its leaves.
A class that a query meets in several trees is scored in the first of them only.  Each block keeps ``k + 1`` classes for each query, with exact
scores, and the lists are merged.

Edge cases: vectors that are null, empty, zero, or hold null or non-finite components take no part, nor do vectors of another length
than the most frequent one (the longer of two equally frequent); rows without id take no part; of rows with the same id and vector
one counts; equal scores go to the smaller id; fewer candidates than ``k`` give shorter lists; an empty table gives none.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from heapq import heappop, heappush

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .blocks import column, sorted_groups
from .common import durable, read

TREES, LEAF, SAMPLE, BLOCK = 8, 128, 16384, 8192
#: Recall on the sample. The sample's neighbours are further away than the whole table's, so the table's recall is higher.
TARGET = 0.94


@dataclass
class Forest:
    """Planes of complete trees: by level, (trees, nodes, dimensions) normals and (trees, nodes) thresholds."""

    normals: list[np.ndarray]
    thresholds: list[np.ndarray]
    trees: int
    depth: int
    probes: int = 1

    def leaves(self, x: np.ndarray) -> np.ndarray:
        """The leaf of each vector in each tree, numbered over the whole forest."""
        out = np.empty((len(x), self.trees), np.int64)
        for t in range(self.trees):
            node = np.zeros(len(x), np.int64)
            for normal, cut in zip(self.normals, self.thresholds, strict=True):
                node = 2 * node + (np.einsum("ij,ij->i", x, normal[t][node]) > cut[t][node])
            out[:, t] = (t << self.depth) + node
        return out

    @property
    def spread(self) -> int:
        """Leaves of all trees."""
        return self.trees << self.depth

    def sides(self, q: np.ndarray) -> np.ndarray:
        """For each query, how far it lies beyond each plane: by tree, planes numbered as in a heap (1 is the root, 2i and 2i + 1 follow i)."""
        out = np.zeros((len(q), self.trees, 1 << self.depth))
        for level, (normal, cut) in enumerate(zip(self.normals, self.thresholds, strict=True)):
            first = 1 << level
            out[:, :, first : 2 * first] = np.einsum("id,tnd->itn", q, normal) - cut
        return out

    def search(self, q: np.ndarray, probes: int | None = None) -> np.ndarray:
        """Leaves of each query in the order in which the shared queue gives them up."""
        wanted, leaves = min(probes or self.probes, self.spread), 1 << self.depth
        out = np.empty((len(q), wanted), np.int64)
        for row, sides in enumerate(self.sides(q)):
            far = np.square(sides).tolist()
            beyond = (sides > 0).tolist()
            queue = [(0.0, t, 1) for t in range(self.trees)]
            found = 0
            while found < wanted:
                cost, t, node = heappop(queue)
                # Down the near side at no cost; the far sides wait in the queue.
                while node < leaves:
                    side = beyond[t][node]
                    heappush(queue, (cost + far[t][node], t, 2 * node + (not side)))
                    node = 2 * node + side
                out[row, found] = t * leaves + node - leaves
                found += 1
        return out


def grow(sample: np.ndarray, trees: int, depth: int, seed: int = 7) -> Forest:
    """Trees whose planes are random and whose thresholds are medians of the sample."""
    rng = np.random.default_rng(seed)
    d = sample.shape[1]
    where = np.zeros((trees, len(sample)), np.int64)
    normals, cuts = [], []
    for level in range(depth):
        normal = rng.standard_normal((trees, 1 << level, d))
        normal /= np.linalg.norm(normal, axis=2, keepdims=True)
        cut = np.zeros((trees, 1 << level))
        for t in range(trees):
            p = np.einsum("ij,ij->i", sample, normal[t][where[t]])
            for node in np.unique(where[t]):
                cut[t, node] = np.median(p[where[t] == node])
            where[t] = 2 * where[t] + (p > cut[t][where[t]])
        normals.append(normal)
        cuts.append(cut)
    return Forest(normals, cuts, trees, depth)


def calibrate(forest: Forest, sample: np.ndarray, k: int, target: float, queries: int = 200) -> None:
    """Set the number of probes: the least that reaches the target recall on the sample, against brute force."""
    q = sample[:: max(1, len(sample) // queries)][:queries]
    true = np.argsort(-(q @ sample.T), axis=1)[:, : k + 1]
    order = forest.search(q, forest.spread)
    leaf = forest.leaves(sample)
    place = np.empty_like(order)
    np.put_along_axis(place, order, np.arange(order.shape[1])[None, :], axis=1)
    # A neighbour is found once the first of its leaves is.
    first = np.stack([place[i][leaf[true[i]]].min(axis=1) for i in range(len(q))])
    forest.probes = int(np.quantile(first, min(target, 1.0), method="higher")) + 1


def vector_classes(rows: DataFrame, id_column: str, vector_column: str, k: int) -> DataFrame:
    """cls (smallest id), v (array of doubles), members (the k + 1 smallest ids) of each distinct usable vector."""
    v = F.col(vector_column).cast("array<double>")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(math.inf)))
    usable = rows.select(F.col(id_column).cast("long").alias("id"), v.alias("v")).where(
        F.col("id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & F.coalesce(finite.__and__(F.exists("v", lambda x: x != 0)), F.lit(False))
    )
    size = usable.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), F.desc("n")).first()
    usable = usable.where(F.size("v") == (size["n"] if size else 0)).withColumn("v", F.transform("v", lambda x: x + F.lit(0.0)))
    # The smallest ids of a vector: ranked with a limit, which Spark applies before the shuffle too.
    ranked = usable.withColumn("h", F.xxhash64("v")).withColumn("rank", F.dense_rank().over(Window.partitionBy("h", "v").orderBy("id")))
    few = ranked.where(F.col("rank") <= k + 1)
    return few.groupBy("h", "v").agg(F.array_sort(F.collect_set("id")).alias("members")).select(F.col("members")[0].alias("cls"), "v", "members")


def _matrix(a: pa.Array) -> np.ndarray:
    flat = a.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False)
    return flat.reshape(len(a), -1)


ROUTED = "grp long, block long, role int, cls long, v binary, leaves binary"
_ROUTED = pa.schema([("grp", pa.int64()), ("block", pa.int64()), ("role", pa.int32()), ("cls", pa.int64()), ("v", pa.binary()), ("leaves", pa.binary())])


def _bytes(rows: np.ndarray) -> list[bytes]:
    return [r.tobytes() for r in rows]


def _route(forest: Forest, sizes: dict[int, int], height: int, kind: str, query: bool):
    """Rows for the groups: a class goes to one block of its group in each tree, with its leaves in all trees; a query goes to all blocks of
    each group in which it searches a leaf, with a bit for each leaf of the forest."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                x = _matrix(part.column(1))
                cls = part.column(0).to_numpy(zero_copy_only=False)
                found = forest.search(x) if query else forest.leaves(x)
                if query:
                    visited = np.zeros((len(x), forest.spread), bool)
                    visited[np.arange(len(x))[:, None], found] = True
                    row, group = np.nonzero(visited.reshape(len(x), -1, 1 << height).any(2))
                    extra = _bytes(np.packbits(visited, axis=1))
                else:
                    row, group = np.repeat(np.arange(len(x)), found.shape[1]), (found >> height).ravel()
                    extra = _bytes(found.astype("<i4"))
                blocks = np.array([-(-sizes.get(int(g), 0) // BLOCK) for g in group], np.int64)
                if query:
                    row, group = np.repeat(row, blocks), np.repeat(group, blocks)
                    ends = np.cumsum(blocks)
                    block = np.arange(len(row)) - np.repeat(ends - blocks, blocks)
                else:
                    block = (cls[row].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64) % np.maximum(blocks, 1)
                vectors = pa.array(_bytes(x.astype(kind)), pa.binary())
                at_row = pa.array(row)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(group), pa.array(block), pa.array(np.full(len(row), int(query), np.int32)), pa.array(cls[row]), vectors.take(at_row), pa.array(extra, pa.binary()).take(at_row)], schema=_ROUTED
                )

    return run


def _best(who: np.ndarray, ids: np.ndarray, score: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of lists of pairs, the best k + 1 classes of each query, each class once."""
    order = np.lexsort((ids, -score, who))
    who, ids, score = who[order], ids[order], score[order]
    once = np.ones(len(who), bool)
    once[1:] = (who[1:] != who[:-1]) | (ids[1:] != ids[:-1])
    who, ids, score = who[once], ids[once], score[once]
    start = np.maximum.accumulate(np.where(np.concatenate(([True], who[1:] != who[:-1])), np.arange(len(who)), 0)) if len(who) else who
    keep = np.arange(len(who)) - start <= k
    return who[keep], ids[keep], score[keep]


#: Pairs that a task gathers before it merges its lists, and before it hands them on.
GATHERED = 400_000


def _unpacked(pieces, kind: str) -> np.ndarray:
    cells = column(pieces, "v").to_pylist()
    return np.frombuffer(b"".join(cells), kind).reshape(len(cells), -1).astype(np.float64)


def _score(k: int, forest_trees: int, depth: int, height: int, kind: str, schema: pa.Schema):
    """Exact scores of a block's queries against its classes; a task merges the lists of all its blocks, so it returns k + 1 pairs of a query at most
    (unless more than GATHERED / 2 remain after merging: then it hands on what it has)."""

    def run(batches):
        held: list = []
        size = 0

        def merged():
            return _best(*(np.concatenate([h[i] for h in held]) for i in range(3)), k)

        for (group, _), pieces in sorted_groups(batches, ["grp", "block"]):
            tree = group >> (depth - height)
            role = column(pieces, "role").to_numpy(zero_copy_only=False)
            cls = column(pieces, "cls").to_numpy(zero_copy_only=False)
            if role[0] or not role[-1]:  # classes come first; without a query or a class there is nothing to score
                continue
            x, extra = _unpacked(pieces, kind), column(pieces, "leaves").to_pylist()
            n = int(np.searchsorted(role, 1))
            own, ids = x[:n], cls[:n]
            leaves = np.frombuffer(b"".join(extra[:n]), "<i4").reshape(n, forest_trees)
            for at in range(n, len(x), 256):
                q, who = x[at : at + 256], cls[at : at + 256]
                visited = np.unpackbits(np.frombuffer(b"".join(extra[at : at + 256]), np.uint8).reshape(len(q), -1), axis=1, count=forest_trees << depth).view(bool)
                meets = visited[:, leaves[:, tree]]
                for t in range(tree):
                    meets &= ~visited[:, leaves[:, t]]
                score = np.where(meets, q @ own.T, -np.inf)
                best = np.argpartition(-score, k, axis=1)[:, : k + 1] if n > k + 1 else np.broadcast_to(np.arange(n), (len(q), n))
                row, col = np.repeat(np.arange(len(q)), best.shape[1]), best.ravel()
                met = meets[row, col]
                row, col = row[met], col[met]
                # One way of summing for all blocks: a pair's score is the same wherever it is found.
                held.append((who[row], ids[col], np.einsum("ij,ij->i", q[row], own[col])))
                size += len(row)
                if size > GATHERED:
                    held = [merged()]
                    size = len(held[0][0])
                    if size > GATHERED // 2:
                        yield pa.RecordBatch.from_arrays([pa.array(c) for c in held[0]], schema=schema)
                        held, size = [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in merged()], schema=schema)

    return run


def nearest(rows: DataFrame, queries: DataFrame, k: int = 20, id_column: str = "vec_id", vector_column: str = "embedding", trees: int = TREES, leaf: int = LEAF, sample: int = SAMPLE, target: float = TARGET) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` nearest rows found for each row of ``queries`` (a subset of ``rows``, by id)."""
    spark = rows.sparkSession
    out = "query_id long, rank int, vec_id long, score double"
    classes = durable(vector_classes(rows, id_column, vector_column, k), "ann-classes")
    total = classes.count()
    if not total:
        return spark.createDataFrame([], out)
    share = min(1.0, sample / total)
    picked = classes.where(F.pmod(F.xxhash64("cls"), F.lit(1 << 30)) < F.lit(int(share * (1 << 30)))).select("cls", "v").toArrow()
    points = _matrix(picked.column("v").combine_chunks())[np.argsort(picked.column("cls").to_numpy(), kind="stable")]
    if not len(points):
        points = _matrix(classes.select("v").limit(64).toArrow().column("v").combine_chunks())
    depth = max(0, min(round(math.log2(max(total / leaf, 1))), int(math.log2(max(len(points) / 8, 1)))))
    forest = grow(points, trees, depth)
    calibrate(forest, points, k, target)

    asked = queries.select(F.col(id_column).cast("long").alias("query_id")).where("query_id is not null").distinct()
    usable = F.col(vector_column).cast("array<double>")
    vectors = rows.select(F.col(id_column).cast("long").alias("query_id"), F.transform(usable, lambda x: x + F.lit(0.0)).alias("v")).join(asked, "query_id", "left_semi").distinct()
    # Which class each query belongs to; null or unusable vectors meet no class.
    of = vectors.withColumn("h", F.xxhash64("v")).join(classes.withColumn("h", F.xxhash64("v")).select("h", F.col("v").alias("cv"), "cls"), "h").where(F.col("v") == F.col("cv")).select("query_id", F.col("cls").alias("query_cls"))
    of = durable(of, "ann-queries")
    searching = classes.join(of.select(F.col("query_cls").alias("cls")).distinct(), "cls", "left_semi").select("cls", "v")

    # Groups of leaves: subtrees of about BLOCK classes.
    height = min(depth, max(0, round(math.log2(max(BLOCK * (1 << depth) / total, 1)))))

    def group_sizes(batches):
        for batch in batches:
            seen, n = np.unique(forest.leaves(_matrix(batch.column(0))) >> height, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(n)], names=["grp", "n"])

    counted = classes.select("v").mapInArrow(group_sizes, "grp long, n long").groupBy("grp").agg(F.sum("n").alias("n")).collect()
    sizes = {r["grp"]: r["n"] for r in counted}  # at most trees x 2 ** depth rows
    # Components that came as floats travel as floats: no digit is lost.
    kind = "<f4" if "array<float>" in dict(rows.dtypes)[vector_column] else "<f8"
    both = classes.select("cls", "v").mapInArrow(_route(forest, sizes, height, kind, False), ROUTED).unionByName(searching.mapInArrow(_route(forest, sizes, height, kind, True), ROUTED))
    dealt = both.repartition("grp", "block").sortWithinPartitions("grp", "block", "role")
    scored = dealt.mapInArrow(_score(k, trees, depth, height, kind, pa.schema([("query_cls", pa.int64()), ("cls", pa.int64()), ("score", pa.float64())])), "query_cls long, cls long, score double")
    best = scored.groupBy("query_cls", "cls").agg(F.max("score").alias("score"))
    top = best.withColumn("place", F.row_number().over(Window.partitionBy("query_cls").orderBy(F.desc("score"), "cls"))).where(F.col("place") <= k + 1)
    members = top.join(classes.select("cls", "members"), "cls").select("query_cls", "score", F.explode("members").alias("vec_id"))
    lists = members.withColumn("place", F.row_number().over(Window.partitionBy("query_cls").orderBy(F.desc("score"), "vec_id"))).where(F.col("place") <= k + 1)
    lists = lists.groupBy("query_cls").agg(F.array_sort(F.collect_list(F.struct("place", "vec_id", "score"))).alias("found"))
    answered = of.join(lists, "query_cls").select("query_id", F.slice(F.filter("found", lambda x: x["vec_id"] != F.col("query_id")), 1, k).alias("found"))
    return answered.select("query_id", F.posexplode("found").alias("at", "x")).select("query_id", (F.col("at") + 1).cast("int").alias("rank"), "x.vec_id", "x.score")


def op7_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest rows found for each row whose id is divisible by 20."""
    rows = read(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return nearest(rows, rows.where(F.col("vec_id") % 20 == 0).select("vec_id"), 20)
