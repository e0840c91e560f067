"""Intermediate tables in the folder that the driver and all executors share.

A lineage is cut by writing a Parquet table under ``spark.checkpoint.dir``. A lost
executor then costs a re-read of files instead of a recomputation, and values
that depend on a partition's number or a row's place stay as they were written.
"""

from __future__ import annotations

import ctypes
import os
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The cluster's checkpoint folder; a folder of our own only in local mode, an error on a cluster without one."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    current = spark.sparkContext.getCheckpointDir()
    if current:
        return current.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="pathforest-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def materialise(df: DataFrame, name: str, partition_by: list[str] | None = None, **measures: Column) -> DataFrame:
    """``df`` written once and read back; its schema is kept, so nothing is inferred.

    ``measures`` are aggregates that the write computes by the way; :func:`measured` returns them.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    seen = Observation() if measures else None
    writer = (df.observe(seen, *[c.alias(n) for n, c in measures.items()]) if measures else df).write.option("compression", "zstd")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    written = spark.read.schema(df.schema).parquet(path)
    written._scratch_path = path
    if measures:
        found = seen.get
        missing = [n for n in measures if n not in found]  # a plan known to be empty is not run
        written._measured = found | (written.agg(*[measures[n].alias(n) for n in missing]).first().asDict() if missing else {})
    return written


def measured(df: DataFrame, name: str):
    """An aggregate that :func:`materialise` was asked for."""
    return df._measured[name]


def give_back() -> None:
    """Return a worker's free memory to the machine at the end of a task, as workers wait for their next one."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None) if os.name == "posix" else None
    if trim:
        trim(0)


def discard(*frames: DataFrame) -> None:
    """Delete tables of :func:`materialise` that nothing reads any more."""
    for df in frames:
        path = getattr(df, "_scratch_path", None)
        if path:
            jvm = df.sparkSession._jvm
            target = jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(target, True)


def shuffle_partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
