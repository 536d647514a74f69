"""Streams: results in files, ids that do not ascend in time."""

import datetime as dt

import duckdb
import pytest

from simreuse.plans import relational

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


@pytest.fixture(scope="module")
def copies(spark, tmp_path_factory):
    """Three copies of the same days with shifted ids: late ids hold early times."""
    at = dt.datetime(2024, 1, 1)
    rows = [(c * 400 + i, at + dt.timedelta(minutes=37 * i), c * 5 + i % 5, "view", 1.0 + i % 7, "{}") for c in range(3) for i in range(400)]
    path = tmp_path_factory.mktemp("copies")
    spark.createDataFrame(rows, EVENTS).coalesce(1).write.parquet(f"{path}/events.parquet")
    return str(path)


def same(spark, name, d):
    db = duckdb.connect()
    db.execute(f"CREATE VIEW events AS SELECT * FROM '{d}/events.parquet/*.parquet'")
    got, want = relational.Q[name](spark, d), db.execute(relational.S[name])
    columns = [c[0] for c in want.description]
    return got, sorted(map(tuple, got.select(*columns).collect())), sorted(map(tuple, want.fetchall()))


def test_dedup_writes_files_and_loses_no_early_rows(spark, copies):
    got, rows, want = same(spark, "st_dedup", copies)
    assert rows == want and len(rows) == 1200
    assert got.inputFiles(), "rows lie in the driver"


def test_sessions_close_and_are_written_once(spark, copies):
    got, rows, want = same(spark, "st_session", copies)
    assert rows == want and len({r[0] for r in rows}) == 15
    assert got.inputFiles(), "rows lie in the driver"


def test_windows_are_made_once_and_results_leave_python_by_group(spark, copies):
    rows, n = relational.source("events", spark, copies)
    before = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            before.add(b.num_rows)
            yield b

    relational.window_files(spark, rows.mapInArrow(counted, rows.schema), 1199)
    assert before.value == rows.count()
    got, rows, want = same(spark, "cr_stream_outputs", copies)
    assert rows == want and got.inputFiles()
