"""Structured Streaming: windows, late rows, deduplication, joins, loading into a frozen schema, watching dependencies.

Every function takes a streaming DataFrame; :func:`replay` makes one from the files of a table and :func:`drain` runs a query over
what is there and returns its result as a table.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import shared_folder


def _folder(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def chunks(df: DataFrame, n: int, order: str) -> str:
    """A folder with ``df`` in ``n`` files that a stream reads one after the other (by hash-free ranges of ``order``)."""
    folder = _folder(df.sparkSession, "chunks")
    low, high = df.agg(F.min(order), F.max(order)).first()
    if low is None:
        df.write.parquet(folder)
        return folder
    width = max(1, -(-(high - low + 1) // n))
    for i in range(n):
        df.where(F.col(order).between(low + i * width, low + (i + 1) * width - 1)).coalesce(1).write.mode("append").parquet(folder)
    return folder


def replay(spark: SparkSession, path: str, schema, files_per_trigger: int | None = None) -> DataFrame:
    """A stream over Parquet files."""
    r = spark.readStream.schema(schema)
    if files_per_trigger:
        r = r.option("maxFilesPerTrigger", files_per_trigger)
    return r.parquet(path)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a query until its input is used up; the written result as a table.  ``complete`` keeps the last batch's, ``append`` all rows."""
    spark = stream.sparkSession
    out, state = _folder(spark, "stream-out"), _folder(spark, "stream-state")
    schema = stream.schema

    def keep(batch: DataFrame, number: int) -> None:
        # One folder a batch, overwritten if the batch is tried again.
        batch.write.mode("overwrite").parquet(f"{out}/{'last' if mode == 'complete' else f'batch={number}'}")

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    path = f"{out}/last" if mode == "complete" else out
    spark.createDataFrame([], schema).write.mode("append").parquet(path if mode == "complete" else f"{out}/batch=-1")
    got = spark.read.parquet(path)
    return got.select(*schema.names)


def with_event_time(events: DataFrame) -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(stream: DataFrame, width: str = "1 day") -> DataFrame:
    w = F.window("ts", width)
    return with_event_time(stream).groupBy(w.alias("w"), "event_type").agg(F.count("*").cast("long").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(stream: DataFrame, width: str = "2 days", slide: str = "1 day") -> DataFrame:
    return with_event_time(stream).groupBy(F.window("ts", width, slide).alias("w")).agg(F.count("*").cast("long").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    """Sessions of a user; they grow while events come, so the watermark closes them."""
    s = with_event_time(stream).withWatermark("ts", "3650 days")
    return s.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").cast("long").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def late_counts(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Windowed counts that leave out rows behind the watermark."""
    s = with_event_time(stream).withWatermark("ts", delay)
    return s.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").cast("long").alias("n")).select(F.col("w.start").alias("start"), "n")


def dedup(stream: DataFrame, keys: list[str], delay: str = "3650 days") -> DataFrame:
    """The first row of each key within the delay."""
    return with_event_time(stream).withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys).select(*keys)


def static_join(stream: DataFrame, customer: DataFrame) -> DataFrame:
    return stream.join(customer, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_name", "c_mktsegment")


def repost_join(stream: DataFrame, again: DataFrame, delay: str = "60 days") -> DataFrame:
    """Events with the event that they repost, where both times are within 30 days."""
    a = with_event_time(stream).withWatermark("ts", delay).select("event_id", "ts", F.expr("CASE WHEN event_id % 10 = 0 AND event_id >= 100 THEN (event_id div 50) * 3 END").alias("ref")).where("ref IS NOT NULL")
    b = with_event_time(again).withWatermark("ts", delay).select(F.col("event_id").alias("original"), F.col("ts").alias("ots"))
    near = (F.col("ots") >= F.col("ts") - F.expr("INTERVAL 30 DAYS")) & (F.col("ots") <= F.col("ts") + F.expr("INTERVAL 30 DAYS"))
    return a.join(b, (F.col("ref") == F.col("original")) & near).select("event_id", "original")


def load_frozen(stream: DataFrame, schema, flat_of=lambda df: df) -> dict[str, DataFrame]:
    """Micro-batches into the relations of a frozen schema: rows whose digest is known already are left out.

    Records with attributes that the schema does not know go to a side table (``_unseen``) as JSON; rows of a relation that share
    the parent value of an earlier row but differ (soft violations) are reported in ``_violations`` and loaded all the same.
    """
    from ..operators.load import KEY, content

    spark = stream.sparkSession
    base = _folder(spark, "frozen")
    known = {a for a, *_ in schema.mapping}
    seen: dict[str, DataFrame] = {}

    def add(batch: DataFrame, number: int) -> None:
        flat = flat_of(batch)
        extra = [c for c in flat.columns if c not in known]
        if extra:
            j = F.to_json(F.struct(*[f"`{c}`" for c in extra]))
            flat.select(j.alias("unseen")).where("unseen <> '{}'").write.mode("overwrite").parquet(f"{base}/_unseen/b={number}")
        for name, rows in content(flat.select(*[c for c in flat.columns if c in known]), schema).items():
            path = f"{base}/{name}"
            # The table of earlier batches only: a batch that is tried again sees what it saw before.
            old = spark.read.schema(rows.schema).parquet(*[f"{path}/b={i}" for i in range(number)]) if number else spark.createDataFrame([], rows.schema)
            rows.join(old.select(KEY), KEY, "left_anti").write.mode("overwrite").parquet(f"{path}/b={number}")

    q = stream.writeStream.foreachBatch(add).option("checkpointLocation", _folder(spark, "frozen-state")).trigger(availableNow=True).start()
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    for name, r in schema.relations.items():
        rows = spark.read.parquet(f"{base}/{name}")
        seen[name] = rows.drop("b")
        if r.root and r.root[0] in rows.columns:
            twice = rows.groupBy(r.root[0]).count().where(f"count > 1 AND `{r.root[0]}` IS NOT NULL")
            seen[f"{name}_violations"] = twice.withColumnRenamed("count", "rows")
    return seen


def fd_monitor(stream: DataFrame, lhs: str, rhs: str) -> DataFrame:
    """The number of distinct ``rhs`` values (NULL is none) of each ``lhs`` value so far, updated batch by batch.

    State: an entry for each distinct pair, by which it is dealt out, and a count for each ``lhs`` value; a value with many
    partners has no state of its own that grows, and none is left out.
    """
    pairs = stream.select(F.col(lhs).cast("string").alias("lhs"), F.col(rhs).cast("string").alias("v")).dropDuplicates(["lhs", "v"])
    return pairs.groupBy("lhs").agg(F.count("v").alias("values"))


def running_strength(monitored: DataFrame) -> DataFrame:
    """Plain strength from the monitor's last state of each key."""
    last = monitored.groupBy("lhs").agg(F.max("values").alias("values"))
    return last.agg(F.count("*").cast("long").alias("uniq"), F.sum("values").cast("long").alias("pairs"), F.round(F.count("*") / F.sum("values"), 6).alias("strength"))
