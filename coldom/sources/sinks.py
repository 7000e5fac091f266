"""Sinks, and a store of stages that resumes."""

from __future__ import annotations

import hashlib
import json
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def write(df: DataFrame, path: str, format: str = "parquet", mode: str = "overwrite", partition_by: tuple[str, ...] = (), bucket_by: tuple[int, str] | None = None, **options) -> None:
    """Files of any format, ``table`` for the catalogue (bucketed if asked for), ``view``, or ``noop``."""
    if format == "view":
        df.createOrReplaceTempView(path)
        return
    writer = df.write.mode(mode).options(**options)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    if format == "table":
        if bucket_by:
            writer = writer.bucketBy(bucket_by[0], bucket_by[1]).sortBy(bucket_by[1])
        writer.saveAsTable(path)
    elif format == "noop":
        df.write.format("noop").mode("overwrite").save()
    else:
        writer.format(format).save(path)


class StageStore:
    """Each stage as a table below ``root``, named by its parameters: a second run with equal parameters reads."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self.computed: list[str] = []

    def path(self, stage: str, params: dict) -> str:
        digest = hashlib.sha256(json.dumps(params, sort_keys=True, default=str).encode()).hexdigest()[:16]
        return f"{self.root}/{stage}-{digest}"

    def get(self, stage: str, params: dict, make: Callable[[], DataFrame]) -> DataFrame:
        path = self.path(stage, params)
        jvm = self.spark.sparkContext._jvm
        done = jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
        if not done.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(done):
            make().write.mode("overwrite").parquet(path)
            self.computed.append(stage)
        return self.spark.read.parquet(path)
