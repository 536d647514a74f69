"""Queries whose job once came from values in the code: they read a given table and equal their SQL."""

import duckdb
import pytest

from simreuse.plans import workloads

D = "/root/testdata/sf0.01"


@pytest.mark.parametrize("name", ["cost_forward_grid", "cost_cr_grid", "cost_backward_grid", "cost_step_grid", "hashing_pays", "length_ranges", "candidate_grids", "default_granularity", "plane_ranges", "candidate_schedule", "planes_fixed_point", "plateau_switch"])
def test_reads_a_table_and_equals_its_sql(spark, name):
    db = duckdb.connect()
    for t in ("documents", "embeddings", "events", "lineitem"):
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{D}/{t}.parquet'")
    got, want = workloads.Q[name](spark, D), db.execute(workloads.S[name])
    columns = [c[0] for c in want.description]
    assert got.inputFiles() and sorted(got.columns) == sorted(columns)
    key = lambda rows: sorted(str(tuple(r)) for r in rows)
    assert key(got.select(*columns).collect()) == key(want.fetchall())
