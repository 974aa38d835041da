"""Sharding by jump consistent hashing: the id and the shard count decide; no ring table.

One pass of the hash gives both the shard among ``n`` and among ``n + 1``: a key either stays or goes to
the new shard.  The 64-bit generator runs on three limbs of 22, 22 and 20 bits, so that no product leaves
the range of a long (ANSI mode stays on).  Slots number the rows of a shard without gaps; rows are ranked
inside (shard, bucket), buckets being hashes of the id, and the buckets' counts are summed up first, so no
task holds a whole shard.

Edge cases: a null id goes by the hash of its text; a null text has no bytes (size 1, checksum 0);
repeated rows get the same shard and different slots; further columns are dropped by the query only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import read, row_key, text_or_empty

MASK22, MASK20 = (1 << 22) - 1, (1 << 20) - 1
#: Fixed value: multiplier of the published generator.
MULTIPLIER = 2862933555777941757
C0, C1, C2 = MULTIPLIER & MASK22, MULTIPLIER >> 22 & MASK22, MULTIPLIER >> 44


def _next(k: Column) -> tuple[Column, Column, Column]:
    """The generator's next state: state * MULTIPLIER + 1 modulo 2**64, by limbs."""
    low = k["k0"] * C0 + 1
    mid = k["k0"] * C1 + k["k1"] * C0 + F.shiftright(low, 22)
    high = k["k0"] * C2 + k["k1"] * C1 + k["k2"] * C0 + F.shiftright(mid, 22)
    return low.bitwiseAND(MASK22), mid.bitwiseAND(MASK22), high.bitwiseAND(MASK20)


def jump_shards(key: Column, shards: int) -> Column:
    """struct(shard, grown): the bucket among ``shards`` and among one more."""
    state = F.struct(
        key.bitwiseAND(MASK22).alias("k0"),
        F.shiftrightunsigned(key, 22).bitwiseAND(MASK22).alias("k1"),
        F.shiftrightunsigned(key, 44).bitwiseAND(MASK20).alias("k2"),
        F.lit(0).cast("long").alias("shard"),
        F.lit(0).cast("long").alias("grown"),
        F.lit(0).cast("long").alias("jump"),
    )

    def step(acc: Column, _: Column) -> Column:
        # Done once the next bucket lies beyond both counts; the fold then passes the state on.
        low, mid, high = _next(acc)
        top = F.shiftleft(high, 11).bitwiseOR(F.shiftright(mid, 11))
        jump = F.floor((acc["jump"] + 1).cast("double") * (F.lit(2147483648.0) / (top + 1).cast("double")))
        moved = F.struct(
            low.alias("k0"),
            mid.alias("k1"),
            high.alias("k2"),
            F.when(acc["jump"] < shards, acc["jump"]).otherwise(acc["shard"]).alias("shard"),
            acc["jump"].alias("grown"),
            jump.alias("jump"),
        )
        return F.when(acc["jump"] > shards, acc).otherwise(moved)

    return F.aggregate(
        F.sequence(F.lit(0), F.lit(shards + 1)),
        state,
        step,
        lambda acc: F.struct(acc["shard"].cast("int").alias("shard"), acc["grown"].cast("int").alias("grown")),
    )


def assign_shards(docs: DataFrame, shards: int = 8, slot_buckets: int = 256, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """size, text_crc32, law, shard, slot and grown_shard beside the other columns of ``docs`` (its text apart)."""
    text = text_or_empty(text_column)
    rows = docs.select(
        *[c for c in docs.columns if c != text_column],
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        row_key(id_column, text_column).alias("_key"),
    )
    rows = rows.withColumn("_jump", jump_shards(F.col("_key"), shards)).withColumn("_bucket", F.pmod(F.xxhash64("_key"), F.lit(slot_buckets)).cast("int"))
    rows = rows.withColumns({"shard": F.col("_jump.shard"), "grown_shard": F.col("_jump.grown")}).drop("_jump")
    # shards * slot_buckets rows at most: bounded by the parameters, whatever the input.
    before = Window.partitionBy("shard").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = rows.groupBy("shard", "_bucket").agg(F.count("*").alias("_n")).withColumn("_before", F.coalesce(F.sum("_n").over(before), F.lit(0))).drop("_n")
    inside = Window.partitionBy("shard", "_bucket").orderBy("_key", "text_crc32", "size")
    return (
        rows.withColumn("_rank", F.row_number().over(inside) - 1)
        .join(F.broadcast(offsets), ["shard", "_bucket"])
        .withColumns({"law": F.lit("key"), "slot": (F.col("_rank") + F.col("_before")).cast("long")})
        .drop("_key", "_bucket", "_rank", "_before")
    )


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shard and slot of each document, for 8 shards and for 9."""
    out = assign_shards(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")
