"""Helpers shared by the operators: reading tables, row keys, durable intermediate tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import settle as durable  # noqa: F401  written tables in the shared folder


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """A table of the corpus; the folder may be in any store that Spark reads."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def text_or_empty(column: str = "text") -> Column:
    """A null text counts as an empty one."""
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def row_key(id_column: str = "doc_id", text_column: str = "text") -> Column:
    """The id; a row without one goes by the hash of its text, so that joins do not lose it."""
    return F.coalesce(F.col(id_column).cast("long"), F.xxhash64(text_or_empty(text_column)))


def fold(id_column: str, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``; a null id is in no training fold (-1)."""
    return F.coalesce(
        F.crc32(F.col(id_column).cast("string").cast("binary")) % F.lit(parts), F.lit(-1)
    ).cast("int")


def small_batches(spark: SparkSession) -> None:
    """Arrow batches of ``PIECE`` rows at most between Spark and Python, where the session's are larger: whole texts can be long.

    This setting may change while a session runs."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= PIECE:
        spark.conf.set(name, str(PIECE))


def give_back() -> None:
    """Returns free memory of a Python worker to the system: the worker lives on between tasks."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library


def map_texts(docs: DataFrame, make, schema: str, id_column: str = "doc_id", text_column: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """Rows made from texts in Arrow batches.

    ``make()`` is called once for each task and gives a function from (list of ids, list of texts, kept columns as
    lists) to a list of columns; null texts arrive as empty ones.  Large batches are cut to ``PIECE`` rows.
    """
    import pyarrow as pa

    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    out = to_arrow_schema(_parse_datatype_string(schema))
    names = [id_column, text_column, *keep]

    def run(batches):
        work = make()
        for batch in batches:
            for at in range(0, batch.num_rows, PIECE):
                part = batch.slice(at, PIECE)
                columns = work(*[part.column(i).to_pylist() for i in range(len(names))])
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, out, strict=True)], schema=out)
        del work
        give_back()

    small_batches(docs.sparkSession)
    picked = [text_or_empty(c).alias(c) if c == text_column else F.col(c) for c in names]
    return docs.select(*picked).mapInArrow(run, schema)


#: Rows handled at once by a Python worker.
PIECE = 512


def filter_texts(docs: DataFrame, make, text_column: str = "text") -> DataFrame:
    """Rows of ``docs``, all columns, whose text passes.  ``make()`` gives a function from texts to booleans."""
    import pyarrow as pa

    place = docs.columns.index(text_column)

    def run(batches):
        passes = make()
        for batch in batches:
            for at in range(0, batch.num_rows, PIECE):
                part = batch.slice(at, PIECE)
                yield part.filter(pa.array(passes([t or "" for t in part.column(place).to_pylist()]), pa.bool_()))
        del passes
        give_back()

    small_batches(docs.sparkSession)
    return docs.mapInArrow(run, docs.schema)
