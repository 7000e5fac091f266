"""Columns that arrive as a stream."""

from __future__ import annotations

import logging
from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

log = logging.getLogger(__name__)

EVENT_SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, schema: str = EVENT_SCHEMA, max_files: int = 8) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def cells_of_events(events: DataFrame) -> DataFrame:
    """``column_id, term, ts``: the event types of a day are a column; JSON keys of ``props`` another."""
    day = F.date_format("ts", "yyyy-MM-dd")
    pairs = F.array(
        F.struct(F.concat(F.lit("events.type/"), day).alias("column_id"), F.array(F.upper("event_type")).alias("terms")),
        F.struct(F.concat(F.lit("events.props/"), day).alias("column_id"), F.coalesce(F.json_object_keys("props"), F.array()).alias("terms")),
    )
    return events.select("ts", F.explode(pairs).alias("p")).select("ts", "p.column_id", F.explode("p.terms").alias("term")).select("column_id", "term", "ts")


def lateness(events: DataFrame) -> str:
    """A watermark delay that no row of a static source can miss: the span of its times. File streams come in no order of time."""
    low, high = events.agg(F.min("ts"), F.max("ts")).first()
    return f"{0 if low is None else int((high - low).total_seconds()) + 1} seconds"


def first_cells(cells: DataFrame, late: str = "1 day") -> DataFrame:
    """Each cell once within the watermark. Rows behind it are dropped; :func:`drain` counts them, :func:`lateness` gives a delay without any."""
    return cells.withWatermark("ts", late).dropDuplicatesWithinWatermark(["column_id", "term"])


def window_columns(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """``start, term, n``: a tumbling or sliding window as a column."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), F.upper("event_type").alias("term")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "term", "n")


def session_columns(events: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """``user_id, start, terms``: a user's session as a column."""
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", late).groupBy("user_id", w.alias("w")).agg(F.array_sort(F.collect_set(F.upper("event_type"))).alias("terms")).select("user_id", F.col("w.start").alias("start"), "terms")


def _mark(column_id: str) -> int:
    import hashlib

    return int.from_bytes(hashlib.blake2b(column_id.encode(), digest_size=8).digest(), "big", signed=True)


def _grow(key: tuple[Any, ...], batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    n, mix = state.get if state.exists else (0, 0)
    for pdf in batches:
        for c in pdf["column_id"]:
            n, mix = n + 1, mix ^ _mark(c)
    state.update((n, mix))
    yield pd.DataFrame({"term": [key[0]], "n_cols": [n], "mix": [mix]})


def term_marks(cells: DataFrame) -> DataFrame:
    """``term, n_cols, mix`` of terms whose column set changed; equal marks mean equal column sets. Cells must be distinct."""
    return cells.groupBy("term").applyInPandasWithState(_grow, "term string, n_cols bigint, mix bigint", "n bigint, mix bigint", "update", GroupStateTimeout.NoTimeout)


def annotate_stream(cells: DataFrame, domains: DataFrame) -> DataFrame:
    """Arriving cells with the strong domains of their term; the static side joins as Spark chooses by its size."""
    return cells.join(domains, "term", "left")


def follow_ups(events: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """``user_id, first_ts, then_ts``: a second event of a user within an interval after a first one."""
    a = events.where(F.col("event_type") == first).select("user_id", F.col("ts").alias("first_ts")).withWatermark("first_ts", late)
    b = events.where(F.col("event_type") == then).select(F.col("user_id").alias("u2"), F.col("ts").alias("then_ts")).withWatermark("then_ts", late)
    on = F.expr(f"user_id = u2 AND then_ts > first_ts AND then_ts <= first_ts + INTERVAL {within}")
    return a.join(b, on).select("user_id", "first_ts", "then_ts")


class Rediscovery:
    """``foreachBatch`` sink: new cells are merged into a table, and the engine runs again over it.

    A batch writes its own partition and compares itself with earlier ones only, so a
    replayed batch writes the same rows once more. The engine is rerun on all cells: supports of
    untouched columns depend on touched ones. ``touched`` tells which columns a batch changed.
    """

    def __init__(self, path: str, run):
        self.path, self.run, self.results, self.touched = path, run, {}, {}

    def batches(self, spark: SparkSession) -> list[int]:
        """Batches written so far, by this driver or one before it."""
        done = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.path}/batch=*/_SUCCESS")
        found = done.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).globStatus(done) or ()
        return sorted(int(f.getPath().getParent().getName().removeprefix("batch=")) for f in found)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        new = batch.select("column_id", "term").distinct()
        earlier = [f"{self.path}/batch={k}" for k in self.batches(spark) if k < batch_id]
        if earlier:
            new = new.join(spark.read.parquet(*earlier), ["column_id", "term"], "left_anti")
        new.write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")
        self.touched[batch_id] = spark.read.parquet(f"{self.path}/batch={batch_id}").select("column_id").distinct()
        self.results[batch_id] = self.run(spark.read.parquet(*earlier, f"{self.path}/batch={batch_id}"))


def drain(stream: DataFrame, path: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over what is there now; its rows are written below ``path`` and read from there.

    ``append`` goes to a file sink, the other modes keep the rows of each batch and give those of the last (``complete``) or all
    (``update``). Rows that came behind the watermark are logged.
    """
    state = checkpoint or f"{path}/_state"
    spark, kind = stream.sparkSession, stream.schema
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True)
    if mode == "append":
        query = writer.format("parquet").option("path", f"{path}/rows").start()
    else:
        query = writer.foreachBatch(lambda df, k: df.write.mode("overwrite").parquet(f"{path}/rows/batch={k:09d}")).start()
    query.awaitTermination()
    late = sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])
    if late:
        log.warning("%d rows came behind the watermark and were dropped", late)
    if mode == "append":
        return spark.read.schema(kind).parquet(f"{path}/rows")
    rows = spark.read.parquet(f"{path}/rows")
    if mode == "complete":
        last = rows.agg(F.max("batch")).first()[0]
        rows = rows.where(F.col("batch") == last)
    return rows.select(*kind.names)
