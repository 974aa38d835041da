"""The corpus pipeline: language, near duplicates, benchmark passages, personal data, tokens.

Each stage takes (spark, docs, sf_dir), works on all rows that the one before kept and returns a DataFrame with the
columns of documents; the last one adds token columns.  ``run`` writes each stage's rows to the shared folder and reads
them again as the next one's input.

Edge cases, by stage: texts that are null or have no letter go in the first, as do texts of 100 n-grams or more that resemble no learned
language more than chance would; of documents linked by similarity 0.8 or
more (and of repeated rows) the one with the smallest id stays; documents that hold a benchmark window go; spans of
personal data give way to their kind in angle brackets, and ``n_chars`` follows; the tokens are those of the redacted text.
An empty table passes through all stages; extra columns stay.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relshape.llm.bpe import encode_documents
from relshape.llm.common import durable, read, row_key, text_or_empty
from relshape.llm.decontam import decontaminate, keyed
from relshape.llm.langid import fit_prototypes, keep_identified
from relshape.llm.minhash import jaccard_classes
from relshape.llm.pii import find_spans, redact


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts for which no language can be told."""
    return keep_identified(docs, *fit_prototypes(docs.select("doc_id", "text", "lang")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near duplicates, the one with the smallest id."""
    stay = jaccard_classes(docs.select("doc_id", "text")).where("stays").select(F.col("key").alias("_k"), F.col("text_hash").alias("_h")).distinct()
    rows = docs.withColumns({"_k": row_key(), "_h": F.xxhash64(text_or_empty())}).join(stay, ["_k", "_h"], "left_semi")
    repeated = rows.groupBy("_k", "_h").count().where("count > 1").take(1)
    return (rows.dropDuplicates(["_k", "_h"]) if repeated else rows).select(*docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a window of the benchmark."""
    found = decontaminate(docs.select("doc_id", "text"), read(spark, sf_dir, "benchmark").select("item_id", "text"))
    return keyed(docs).join(found.select("_key"), "_key", "left_anti").select(*docs.columns)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data by its kind."""
    clean = redact(find_spans(docs))
    if "n_chars" in docs.columns:
        clean = clean.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return clean.select(*docs.columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Adds n_tokens, ids and decoded."""
    return encode_documents(docs, with_ids=True, keep=tuple(c for c in docs.columns if c not in ("doc_id", "text")))


STAGES = [
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("personal_data", personal_data),
    ("tokens", tokens),
]

#: Prototypes, MinHash and merges are beyond SQL; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = durable(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
