from datetime import datetime

import duckdb
import pytest
from compare import rows_of, sql_rows

from series_speech.queries import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(name, spark, duck, small):
    assert rows_of(QUERIES[name](spark, small)) == sql_rows(duck, ORACLES[name])


def test_entry_and_registry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 1
    assert set(e.oracle_sql()) <= set(e.queries())


def test_rows_only_queries_run(spark, small):
    for name in ("pla_full_orders", "speech_by_key", "bootstrap_weights", "stream_level_changes", "speech_sql_function"):
        assert QUERIES[name](spark, small).count() > 0, name


def _same_on(spark, folder, table, columns, rows, *names):
    """Whether the queries give their SQL's rows on a small table of these rows."""
    spark.createDataFrame(rows, columns).coalesce(1).write.parquet(f"{folder}/{table}.parquet")
    con = duckdb.connect()
    con.execute("SET threads = 1")
    con.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{folder}/{table}.parquet/*.parquet')")
    for name in names:
        assert rows_of(QUERIES[name](spark, str(folder))) == sql_rows(con, ORACLES[name]), name


def test_least_value_at_several_events(spark, tmp_path):
    rows = [(1, "view", None), (2, "view", 0.5), (3, "view", 0.0), (4, "view", 0.0), (5, "view", 7.0), (6, "click", 2.0), (7, "click", 2.0), (8, "error", None)]
    _same_on(spark, tmp_path, "events", "event_id bigint, event_type string, value double", rows, "agg_moments")


def test_logarithm_of_zero_and_less(spark, tmp_path):
    rows = [(1, 0.0), (2, -0.0), (3, -2.5), (4, None), (5, 0.01), (6, 50.0), (7, 125.25)]
    _same_on(spark, tmp_path, "events", "event_id bigint, value double", rows, "math_functions")


OF_EVENTS = ["best_pair_exhaustive", "greedy_pair", "grid_days_events", "probe_candidates", "probe_separation"]
OF_ORDERS = ["bootstrap_draws", "grid_months_1997", "grid_quarters_all", "lattice_values"]


def test_rows_come_from_events(spark, small, tmp_path):
    rows = [(k, datetime(2024, 1, 3 + k % 20, k % 24, 30), ("view", "click", "error")[k % 3], k * 37 % 101 / 4) for k in range(200)]
    rows += [(900, datetime(2023, 5, 1), "view", 9e6), (901, datetime(2024, 1, 31), "view", 9e6), (902, datetime(2024, 1, 2), "view", None)]
    _same_on(spark, tmp_path, "events", "event_id bigint, ts timestamp_ntz, event_type string, value double", rows, *OF_EVENTS)
    for name in OF_EVENTS:
        assert rows_of(QUERIES[name](spark, str(tmp_path))) != rows_of(QUERIES[name](spark, small)), name


def test_rows_come_from_orders(spark, small, tmp_path):
    rows = [(k, datetime(1997, 3 + k % 4, 1 + k % 20), 0.05 * 7**k) for k in range(8)]
    _same_on(spark, tmp_path, "orders", "o_orderkey bigint, o_orderdate timestamp_ntz, o_totalprice double", rows, *OF_ORDERS)
    for name in OF_ORDERS:
        assert rows_of(QUERIES[name](spark, str(tmp_path))) != rows_of(QUERIES[name](spark, small)), name
