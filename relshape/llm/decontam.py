"""Benchmark decontamination through a positional inverted index of the training documents.

The benchmark is cut into windows of ``width`` consecutive words.  A first pass counts the benchmark's
terms over all documents.  For each window the two rarest terms are taken; the second pass stores postings
(term, document, position) of those terms alone, with the words around each posting of a rarest term.
Shifting a posting back by its term's offset in a window gives the window's start; starts that both lists
agree on are kept, and the stored surroundings check the remaining words (exact phrases).  A proximity match
asks only that the second term stands at most ``distance`` words from its place beside the rarest one; both
positions are in the stored surroundings.  Only DataFrame functions run.

No join or group of documents goes by term, so a frequent term meets in no single task: tables of terms are
broadcast, in blocks of ``broadcast_terms`` rows where the benchmark has more; counts are added up before they are sent by term;
postings are dealt by document and start.

Edge cases: null or empty texts have no words; an item of fewer than ``width`` words is one window, one of
no words is none; a window of one word is near where it is exact; equal windows of several items count for each; repeated rows
get equal results; rows without id go by the hash of their text; extra columns are ignored; an empty benchmark leaves all clean.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import durable, read, row_key, text_or_empty

WIDTH = 10
#: Words by which the second term of a proximity match may be out of its place.
NEAR = 3
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Fixed value: what stands between words.
BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(column: str = "text") -> Column:
    """The words of a text: ASCII letters in lower case, digits, and all characters beyond ASCII."""
    text = text_or_empty(column)
    # Of ASCII text the cheaper function gives the same.
    low = F.when(F.octet_length(text) == F.length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))
    return F.array_remove(F.split(low, BETWEEN), "")


def benchmark_windows(benchmark: DataFrame, width: int = WIDTH, item_column: str = "item_id", text_column: str = "text") -> DataFrame:
    """One row for each window of each item: window (number), item_id (string), terms (array)."""
    w = F.col("_w")
    n = F.size(w)
    starts = F.when(n >= width, F.sequence(F.lit(1), n - width + 1)).when(n > 0, F.array(F.lit(1))).otherwise(F.array().cast("array<int>"))
    cut = benchmark.select(F.col(item_column).cast("string").alias("item_id"), words(text_column).alias("_w")).select("item_id", "_w", F.explode(starts).alias("_s"))
    return cut.select("item_id", F.slice(w, F.col("_s"), width).alias("terms")).distinct()


def _with_small(rows: DataFrame, small: DataFrame, on: str, key: str, n: int, most: int) -> DataFrame:
    """Join with a table of ``n`` rows (counted): broadcast, in blocks by the hash of ``key`` where they are more than ``most``."""
    blocks = max(1, -(-n // most))
    parts = [small] if blocks == 1 else [small.where(F.pmod(F.xxhash64(key), F.lit(blocks)) == i) for i in range(blocks)]
    out = None
    for part in parts:
        joined = rows.join(F.broadcast(part), on)
        out = joined if out is None else out.unionByName(joined)
    return out


def plan_anchors(tokens: DataFrame, windows: DataFrame, broadcast_terms: int) -> DataFrame:
    """Each distinct phrase with its rarest term, the next one, and their offsets; counts are over all documents."""
    # 128 bits stand for a phrase: shuffles carry them instead of its words.
    phrases = windows.select("terms").distinct().withColumn("phrase", F.struct(F.xxhash64("terms").alias("a"), F.xxhash64("terms", F.lit(1)).alias("b")))
    terms = durable(phrases.select(F.explode("terms").alias("term")).distinct(), "decontam-terms")
    n_terms = terms.count()
    every = tokens.select(F.explode("_w").alias("term"))
    # Beyond the bound all words are counted: tasks add up theirs first, so a term is one row of each.
    counted = every.join(F.broadcast(terms), "term") if n_terms <= broadcast_terms else every
    counts = counted.groupBy("term").agg(F.count("*").alias("df"))
    counts = durable(counts if n_terms <= broadcast_terms else counts.join(terms, "term"), "decontam-counts")
    placed = phrases.select("phrase", "terms", F.posexplode("terms").alias("offset", "term"))
    # A phrase with a term that no document holds cannot occur: it has fewer counted terms than terms.
    ranked = _with_small(placed, counts, "term", "term", n_terms, broadcast_terms)
    best = ranked.groupBy("phrase", "terms").agg(F.array_sort(F.collect_list(F.struct("df", "offset", "term"))).alias("_all"))
    return best.where(F.size("_all") == F.size("terms")).select("phrase", "terms", F.slice("_all", 1, 2).alias("_best"))


class Index:
    """Windows with their anchors, and the postings of these over the documents (columns _key and _w, the words)."""

    def __init__(self, docs: DataFrame, windows: DataFrame, width: int = WIDTH, broadcast_terms: int = 200_000, distance: int = NEAR):
        self.most, self.distance = broadcast_terms, distance
        self.anchors = durable(plan_anchors(docs, windows, broadcast_terms), "decontam-anchors")
        best = F.col("_best")
        self.roles = self.anchors.select("phrase", "terms", F.size("terms").alias("n"), F.posexplode(best).alias("role", "_b"), F.get(best, F.lit(1)).alias("_second")).select(
            "phrase", "n", "role", F.col("_b.term").alias("term"), F.col("_b.offset").alias("offset"), "terms", F.col("_second.term").alias("second"), (F.col("_second.offset") - F.col("_b.offset")).alias("apart")
        )
        chosen = durable(self.roles.groupBy("term").agg(F.min("role").alias("least")), "decontam-chosen")
        self.n = self.roles.count()
        # The surroundings go with postings that some window starts from: a window's other words, and those out of place by the distance.
        self.reach = width - 1 + distance
        around = F.when(F.col("least") == 0, F.slice("_w", F.greatest(F.col("pos") - self.reach + 1, F.lit(1)), F.lit(2 * self.reach + 1)))
        postings = _with_small(docs.select("_key", "_w", F.posexplode("_w").alias("pos", "term")), chosen, "term", "term", chosen.count(), broadcast_terms)
        self.postings = durable(postings.select("_key", "pos", "term", around.alias("around")), "decontam-postings")

    def _hits(self, role: int | None = None) -> DataFrame:
        """Postings beside the windows that they may belong to, with the window's start and the posting's place in its surroundings."""
        roles = self.roles if role is None else self.roles.where(F.col("role") == role)
        rows = self.postings if role is None else self.postings.where("around is not null")
        hits = _with_small(rows, roles, "term", "phrase", self.n, self.most)
        return hits.withColumns({"start": F.col("pos") - F.col("offset"), "at": F.least("pos", F.lit(self.reach))})

    def phrases(self) -> DataFrame:
        """Occurrences (_key, start, length, terms, phrase) of whole windows."""
        # Only lists of the rarest terms are compared with the phrase; the others give their positions alone.
        inside = F.slice("around", F.greatest(F.col("at") - F.col("offset"), F.lit(0)) + 1, F.col("n")) == F.col("terms")
        # Lists of both terms, shifted, must agree on the start; the surroundings confirm the rest.
        met = self._hits().where((F.col("start") >= 0) & ((F.col("role") == 1) | inside)).groupBy("_key", "phrase", "start", "n").agg(F.min("role").alias("_a"), F.max("role").alias("_b"))
        met = met.where((F.col("_a") == 0) & ((F.col("_b") == 1) | (F.col("n") == 1)))
        return _with_small(met, self.anchors.select("phrase", "terms"), "phrase", "phrase", self.n, self.most).select("_key", "start", F.col("n").alias("length"), "terms", "phrase")

    def near(self) -> DataFrame:
        """Places (_key, start, length, terms) where a window's second rarest term stands at most ``distance`` words from its place beside the rarest one."""
        place = F.col("at") + F.col("apart")
        first = F.greatest(place - self.distance, F.lit(0))
        span = F.slice("around", first + 1, F.greatest(place + self.distance - first + 1, F.lit(0)))
        return self._hits(0).where((F.col("n") == 1) | F.array_contains(span, F.col("second"))).select("_key", "start", F.col("n").alias("length"), "terms").distinct()


def decontaminate(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, id_column: str = "doc_id", text_column: str = "text", broadcast_terms: int = 200_000, distance: int | None = None) -> DataFrame:
    """One row (_key, n_hit, n_items, items) for each document that holds a window; ``_key`` as :func:`keyed` gives it.

    With a ``distance`` also a row for each document with a proximity match, and n_near, the number of items that match so."""
    tokens = keyed(docs, id_column, text_column).select("_key", words(text_column).alias("_w"))
    windows = durable(benchmark_windows(benchmark, width), "decontam-windows")
    index = Index(tokens, windows, width, broadcast_terms, distance or 0)
    found = durable(index.phrases(), "decontam-hits")
    # Overlapping occurrences: each adds only the words beyond the furthest end before it.
    spans = found.groupBy("_key", "start").agg(F.max(F.col("start") + F.col("length")).alias("end"))
    before = F.max("end").over(Window.partitionBy("_key").orderBy("start").rowsBetween(Window.unboundedPreceding, -1))
    added = spans.withColumn("_from", F.greatest("start", F.coalesce(before, F.lit(0)))).select("_key", F.greatest(F.col("end") - F.col("_from"), F.lit(0)).alias("_add"))
    hit = added.groupBy("_key").agg(F.sum("_add").cast("long").alias("n_hit"))

    def with_items(rows: DataFrame) -> DataFrame:
        return rows.select("_key", "terms").distinct().join(windows, "terms").groupBy("_key").agg(F.array_sort(F.collect_set("item_id")).alias("items"))

    rows = hit.join(with_items(found), "_key").select("_key", "n_hit", F.size("items").cast("long").alias("n_items"), "items")
    if distance is None:
        return rows
    near = with_items(index.near()).select("_key", F.size("items").cast("long").alias("n_near"))
    zero = F.lit(0).cast("long")
    return near.join(rows, "_key", "full").select("_key", *[F.coalesce(c, zero).alias(c) for c in ("n_hit", "n_items")], "items", F.coalesce("n_near", zero).alias("n_near"))


def keyed(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """``docs`` with ``_key``: id and hash of the text, so that rows of one id but other text stay apart."""
    return docs.withColumn("_key", F.struct(row_key(id_column, text_column).alias("id"), F.xxhash64(text_or_empty(text_column)).alias("h")))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of each document inside benchmark windows, the items they come from, and the number of items that match by proximity."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    found = decontaminate(docs, read(spark, sf_dir, "benchmark").select("item_id", "text"), distance=NEAR)
    rows = keyed(docs).select("doc_id", "_key", F.size(words()).cast("long").alias("n_words"))
    zero = F.lit(0).cast("long")
    return rows.join(found, "_key", "left").select(
        "doc_id",
        "n_words",
        F.coalesce("n_hit", zero).alias("n_hit"),
        F.coalesce("n_items", zero).alias("n_items"),
        F.sha2(F.coalesce(F.array_join("items", ","), F.lit("")), 256).alias("items_sha256"),
        (F.coalesce("n_hit", zero) > 0).alias("contaminated"),
        F.coalesce("n_near", zero).alias("n_near"),
    )
