"""Small helpers that the operators share."""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def id_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Just the id and the text (null: empty), whatever other columns there are."""
    return docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def fresh(df: DataFrame, name: str) -> str:
    """``name``, or that with marks behind it until no column of ``df`` has it, in whatever case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def filter_arrow(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], np.ndarray]]) -> DataFrame:
    """The rows of ``df``, columns as they are, where ``make()(batch)`` is true."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = make()
        for b in batches:
            yield b.filter(pa.array(f(b), pa.bool_())) if b.num_rows else b

    return df.mapInArrow(run, df.schema)


def fold(doc_id, folds: int):
    """Native crc32 fold of the id as text; a null id belongs to no fold and is treated as fold 0."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % folds, F.lit(0)).cast("int")


def fold_of(doc_id: int, folds: int) -> int:
    return zlib.crc32(str(doc_id).encode()) % folds


def matrix(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """Rows of an array column; no rows give a matrix of no columns."""
    rows = column.to_pylist()
    return np.array(rows, float).reshape(len(rows), -1 if rows else 0)


def slices(b: pa.RecordBatch, column: str, limit: int) -> Iterator[pa.RecordBatch]:
    """Consecutive rows of ``b`` with at most ``limit`` bytes in ``column``; a longer row comes alone."""
    ends = np.cumsum(pc.fill_null(pc.binary_length(b.column(column)), 0).to_numpy(zero_copy_only=False))
    at = 0
    while at < b.num_rows:
        before = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, before + limit, side="right")))
        yield b.slice(at, stop - at)
        at = stop


def map_arrow(df: DataFrame, schema: str, make: Callable[[], Callable[[pa.RecordBatch], dict | None]], limit: int | None = None) -> DataFrame:
    """``mapInArrow`` with a per-task state: ``make()`` builds it, then it turns each batch into columns.

    With ``limit`` batches are cut to that many bytes of ``text``, for results much larger than their texts.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = make()
        for whole in batches:
            for b in slices(whole, "text", limit) if limit else (whole,):
                if b.num_rows and (out := f(b)) is not None:
                    yield pa.RecordBatch.from_pydict({k: _array(v) for k, v in out.items()})

    return df.mapInArrow(run, schema)


def _array(v):
    return v if isinstance(v, pa.Array) else v.combine_chunks() if isinstance(v, pa.ChunkedArray) else pa.array(v)
