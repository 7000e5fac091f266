"""Streams drained over small files."""

import datetime as dt
import time

from coldom.streaming import incremental as inc

SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def write(spark, path, rows, n=1):
    spark.createDataFrame(rows, SCHEMA).coalesce(n).write.mode("append").parquet(path)


def at(day, hour=0):
    return dt.datetime(2024, 1, day, hour)


def test_cells_and_marks(spark, tmp_path):
    p = f"{tmp_path}/in"
    write(spark, p, [(1, at(1), 1, "view", 1.0, '{"k": 1}'), (2, at(1, 2), 1, "view", 1.0, None), (3, at(2), 2, "click", 1.0, '{"j": 2}')])
    cells = inc.first_cells(inc.cells_of_events(inc.event_stream(spark, p)))
    got = {tuple(r) for r in inc.drain(cells.select("column_id", "term"), f"{tmp_path}/c1").collect()}
    assert got == {("events.type/2024-01-01", "VIEW"), ("events.props/2024-01-01", "k"), ("events.type/2024-01-02", "CLICK"), ("events.props/2024-01-02", "j")}
    static = inc.cells_of_events(inc.event_stream(spark, p)).select("column_id", "term")
    marks = inc.drain(inc.term_marks(static), f"{tmp_path}/c2", "update").collect()
    assert {(r.term, r.n_cols) for r in marks} == {("VIEW", 2), ("CLICK", 1), ("k", 1), ("j", 1)}


def test_late_rows_are_dropped_and_logged(spark, tmp_path, caplog):
    p = f"{tmp_path}/late"
    for k, row in enumerate([(1, at(10), 1, "view", 1.0, None), (3, at(11), 1, "view", 1.0, None), (2, at(5), 1, "view", 1.0, None), (4, at(12), 1, "view", 1.0, None)]):
        write(spark, p, [row])
        time.sleep(1.1)  # files are read in the order of their times, to the second
    got = {r.column_id[-2:] for r in inc.drain(inc.first_cells(inc.cells_of_events(inc.event_stream(spark, p, max_files=1))).select("column_id", "term"), f"{tmp_path}/c3").collect()}
    assert got == {"10", "11", "12"} and "behind the watermark" in caplog.text


def test_no_cell_is_lost_in_any_order_of_files(spark, tmp_path):
    rows = [(i, at(1 + i * 7 % 28), i % 3, "view" if i % 2 else "click", 1.0, None) for i in range(60)]
    p = f"{tmp_path}/many"
    spark.createDataFrame(rows, SCHEMA).repartition(30).write.parquet(p)
    events = spark.read.schema(SCHEMA).parquet(p)
    cells = inc.first_cells(inc.cells_of_events(inc.event_stream(spark, p, max_files=4)), inc.lateness(events)).select("column_id", "term")
    got = sorted(map(tuple, inc.drain(cells, f"{tmp_path}/c8").collect()))
    assert got == sorted({(f"events.type/2024-01-{1 + i * 7 % 28:02d}", "VIEW" if i % 2 else "CLICK") for i in range(60)})


def test_rediscovery_and_replay(spark, tmp_path):
    cells = lambda rows: spark.createDataFrame(rows, "column_id string, term string")
    sink = inc.Rediscovery(f"{tmp_path}/re", lambda df: sorted(map(tuple, df.collect())))
    sink(cells([("a", "x"), ("a", "y")]), 0)
    sink(cells([("a", "y"), ("b", "x")]), 1)
    want = [("a", "x"), ("a", "y"), ("b", "x")]
    assert sink.results[1] == want and [r.column_id for r in sink.touched[1].collect()] == ["b"]
    again = inc.Rediscovery(f"{tmp_path}/re", sink.run)  # after a restart the last batch comes again
    again(cells([("a", "y"), ("b", "x")]), 1)
    assert again.results[1] == want
    again(cells([("c", "z")]), 2)
    assert again.results[2] == [*want, ("c", "z")]


def test_annotated_stream(spark, tmp_path):
    p = f"{tmp_path}/an"
    write(spark, p, [(1, at(1), 1, "view", 1.0, None), (2, at(2), 1, "other", 1.0, None)])
    domains = spark.createDataFrame([("actions", "VIEW")], "domain_id string, term string")
    marked = inc.annotate_stream(inc.cells_of_events(inc.event_stream(spark, p)), domains)
    assert {(r.term, r.domain_id) for r in inc.drain(marked.select("term", "domain_id"), f"{tmp_path}/c9").collect()} == {("VIEW", "actions"), ("OTHER", None)}


def test_windows_and_follow_ups(spark, tmp_path):
    p = f"{tmp_path}/w"
    write(spark, p, [(1, at(1, 1), 1, "view", 1.0, None), (2, at(1, 1).replace(minute=20), 1, "purchase", 1.0, None), (3, at(9), 1, "view", 1.0, None)])
    w = inc.drain(inc.window_columns(inc.event_stream(spark, p)), f"{tmp_path}/c5", "complete").collect()
    assert {(r.term, r.n) for r in w} == {("VIEW", 1), ("PURCHASE", 1)}
    f = inc.drain(inc.follow_ups(inc.event_stream(spark, p), "view", "purchase"), f"{tmp_path}/c6").collect()
    assert len(f) == 1 and f[0].user_id == 1
    s = inc.drain(inc.session_columns(inc.event_stream(spark, p)), f"{tmp_path}/c7", "complete").collect()
    assert sorted(map(tuple, (r.terms for r in s))) == [("PURCHASE", "VIEW"), ("VIEW",)]
