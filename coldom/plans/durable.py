"""Cutting lineage in the folder that every executor can reach."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_written: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of ``spark.checkpoint.dir``; a temporary one only where that setting is absent (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="coldom-checkpoint-"))
    return sc.getCheckpointDir().rstrip("/")


def stored(df: DataFrame, label: str) -> DataFrame:
    """``df`` as a table in the shared folder, and its reader.

    Unlike a checkpoint it can be read by column, and the optimizer starts afresh:
    checkpoints hand on all constraints of their plan, which iterations pile up.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _written.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def durable(df: DataFrame) -> DataFrame:
    """A stage or a round of an iteration."""
    return stored(df, "stage")


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def discard(df: DataFrame) -> None:
    """Delete a table of :func:`stored` whose readers have all been written out; other frames are left alone."""
    path = getattr(df, "_stored_at", None)
    if path in _written:
        _written.remove(path)
        _delete(df.sparkSession, path)


def clear(spark: SparkSession) -> int:
    """Delete the tables written so far by this driver; call it when results are safe elsewhere."""
    n = len(_written)
    while _written:
        _delete(spark, _written.pop())
    return n
