"""Aggregate functions in Arrow batches, and the corpus as a data source, for what SQL users bring along."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import IntegerType


@F.pandas_udf(IntegerType())
def steepest_cut(values: pd.Series) -> int:
    """How many of a group's values, largest first, stand before their steepest drop (the end drops to 0): the reference for ``steepest_drop``."""
    v = sorted(values.dropna().tolist(), reverse=True)
    drops = [round(a - b, 9) for a, b in zip(v, [*v[1:], 0.0])]
    return drops.index(max(drops)) + 1 if drops else 0


class CorpusSource(DataSource):
    """``spark.read.format("coldom.corpus").option("path", ...)``: cells of every string column of the Parquet tables in a folder.

    A table's row groups are the partitions. The folder must be one that Python can
    open on every executor; ``readers.crawl`` takes tables from wherever Spark reads.
    """

    @classmethod
    def name(cls) -> str:
        return "coldom.corpus"

    def schema(self) -> str:
        return "column_id string, term string"

    def reader(self, schema) -> CorpusReader:
        return CorpusReader(self.options["path"])


class RowGroup(InputPartition):
    def __init__(self, path: str, table: str, number: int):
        self.path, self.table, self.number = path, table, number


class CorpusReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path.removeprefix("file://")

    def partitions(self) -> list[RowGroup]:
        from pathlib import Path

        import pyarrow.parquet as pq

        files = sorted(Path(self.path).glob("*.parquet"))
        return [RowGroup(str(f), f.stem, k) for f in files if f.is_file() for k in range(pq.ParquetFile(f).num_row_groups)]

    def read(self, part: RowGroup) -> Iterator[pa.RecordBatch]:
        import pyarrow.parquet as pq

        file = pq.ParquetFile(part.path)
        names = [f.name for f in file.schema_arrow if pa.types.is_string(f.type) or pa.types.is_large_string(f.type)]
        for batch in file.iter_batches(row_groups=[part.number], columns=names):
            for name in names:
                term = batch.column(name).unique().drop_null().cast(pa.string())
                yield pa.RecordBatch.from_arrays([pa.array([f"{part.table}.{name}"] * len(term), pa.string()), term], ["column_id", "term"])
