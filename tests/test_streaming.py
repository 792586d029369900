"""Edit streams: batch equals stream, replays are harmless, late edits go aside."""

import datetime as dt

from malleon.sources import readers
from malleon.streaming import edits


def log(spark, rows):
    return spark.createDataFrame([(i, dt.datetime(2024, 1, 1, 0, m), r, a, v) for i, m, r, a, v in rows], "edit_id long, ts timestamp, row_id long, attr string, new_value string")


def test_replay_and_late_edits(spark):
    cells = edits.CellTable(spark)
    one = log(spark, [(1, 1, 1, "x", "a"), (2, 5, 1, "x", "b"), (2, 5, 1, "x", "b")])
    late = log(spark, [(3, 3, 1, "x", "late"), (4, 9, 2, "x", "c")])
    for batch in (one, one, late, late):
        cells.apply(batch)
    assert {(r.row_id, r.new_value) for r in cells.state.collect()} == {(1, "b"), (2, "c")}
    assert [r.edit_id for r in cells.late.where("new_value = 'late'").collect()] == [3]


def test_stream_equals_batch_in_any_order(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    folder = f"file://{tmp_path}/log"
    for part in (1, 0, 2):
        events.where(f"event_id % 3 = {part}").coalesce(1).write.mode("append").parquet(folder)
    cells = edits.CellTable(spark)
    stream = edits.deduplicated(edits.as_edits(readers.edit_log(spark, folder, edits.EVENTS, files_a_batch=1)), "60 days")
    edits.drain(stream, cells.apply, f"{tmp_path}/checkpoint")
    want = {tuple(r) for r in edits.last_writes(edits.as_edits(events)).select("row_id", "attr", "new_value").collect()}
    assert {tuple(r) for r in cells.state.select("row_id", "attr", "new_value").collect()} == want


def test_windows_and_sessions(spark):
    rows = log(spark, [(1, 0, 1, "x", "a"), (2, 10, 1, "y", "b"), (3, 40, 1, "x", "c")])
    assert sum(r.edits for r in edits.windows(rows, "30 minutes").collect()) == 3
    assert sorted(r.edits for r in edits.sessions(rows, "15 minutes").collect()) == [1, 2]


def test_spreadsheets(spark, tmp_path):
    (tmp_path / "sheet.csv").write_text("who,cell\nAnn,1\nBen,\n")
    assert [tuple(r) for r in readers.spreadsheet(spark, f"file://{tmp_path}/sheet.csv", "who string, cell string").collect()] == [("Ann", "1"), ("Ben", None)]
    df = spark.createDataFrame([(1, [(2,)])], "a int, r array<struct<b: int>>")
    readers.save_nested(df, f"file://{tmp_path}/n", "json")
    assert readers.json_rows(spark, f"file://{tmp_path}/n", df.schema).collect() == df.collect()
