"""A local session for tests and benchmarks, and the folder that executors share."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def local_session(cpus: int = 8, partitions: int = 8, memory: str = "8g", name: str = "relshape") -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .appName(name)
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir as the session has it.

    Where it is unset, a temporary folder serves a local session; on a cluster that would be another folder on each machine, so it is an error."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
    return os.path.join(tempfile.gettempdir(), "relshape-shared")


#: Bytes of a method that HotSpot still compiles.
COMPILED_BYTES = "8000"


def small_methods(spark: SparkSession) -> None:
    """Stages whose generated method HotSpot would only interpret run operator by operator: wide projections give such methods."""
    spark.conf.set("spark.sql.codegen.hugeMethodLimit", COMPILED_BYTES)


def settle(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a written table in the shared folder: later jobs read it instead of computing it again, also after executors are lost.

    The table is deleted when the session's process ends."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    there = spark._jvm.org.apache.hadoop.fs.Path(path)
    there.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).deleteOnExit(there)
    return spark.read.schema(df.schema).parquet(path)


def spread(df: DataFrame, name: str) -> DataFrame:
    """A written table again in as many parts as there are cores, where it has fewer: work on a small table must not fall to a few tasks."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    # A file of one row group is one task's work, into however many splits its bytes are cut.
    if df.rdd.getNumPartitions() > 4 * cores or len(df.inputFiles()) >= cores:
        return df
    return settle(df.repartition(cores), name)
