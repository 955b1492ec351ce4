"""A few whole queries against DuckDB on the smallest tables, and what the driver asks of the entry module."""

import duckdb
import pytest

import __spark_entry__ as driver
from pathsieve import catalogue

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def test_every_oracle_belongs_to_a_query():
    assert set(driver.oracle_sql()) <= set(driver.queries())
    assert set(catalogue.oracle_sql()) >= {"carrier_events", "multiply_rows", "candidates_join", "metrics_markov", "compare_horizon_4"}


#: One of each kind; the driver holds all of them against SQL on a larger size.
SOME = [
    "carrier_orders", "carrier_lineitem", "resample_events_6h", "cells_back_hilbert", "logs_events", "store_pointers", "store_phase_on_disk", "transition_k2", "saved_model_k2", "with_stays_k2", "csr_rows_k1",
    "tiles_sparse_k2", "projection_table_k2", "multiply_sparse_diagonals", "multiply_sparse_tiles", "multiply_ordinary_k1", "state_tensor_mixed_k2", "state_sizes_k2", "mask_k3", "candidates_join", "candidates_descent", "candidates_backoff_k2",
    "metrics_by_eps_second_city", "horizons_second_city", "generation_space", "baseline_max_speed", "baseline_velocity_stepwise", "travel_time_grid", "verify_hidden_markov", "verify_pattern", "convergence_k2",
    "owners_cube", "owners_sets", "subqueries_returning", "pruners_long", "points_in_windows", "stream_cell_counts", "stream_late_slice", "stream_trips", "stream_speeds", "stream_paths_k3", "stream_learn", "stream_standing", "stream_hits",
]


@pytest.mark.parametrize("name", SOME)
def test_against_sql(spark, db, name):
    got = catalogue.queries()[name](spark, SF)
    cols = sorted(got.columns)
    want = db.sql(catalogue.oracle_sql()[name])
    assert sorted(want.columns) == cols
    order = ", ".join(cols)
    plain = lambda v: v if v is None or isinstance(v, str) else float(v)
    mine = sorted((tuple(map(plain, r)) for r in got.select(*cols).collect()), key=repr)
    theirs = sorted((tuple(map(plain, r)) for r in db.sql(f"SELECT {order} FROM ({catalogue.oracle_sql()[name]})").fetchall()), key=repr)
    assert mine == theirs


def test_entry(spark):
    out = driver.entry(spark)
    assert out.columns == ["query_id", "objects", "candidates", "truth", "hits", "selectivity", "precision", "recall"]
    assert out.count() == 8


def test_whole_batches_are_asked(spark):
    for name in ("multiply_ordinary_k1", "baseline_velocity_stepwise"):
        assert catalogue.queries()[name](spark, SF).select("query_id").distinct().count() > 1
