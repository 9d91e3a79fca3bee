"""Queries against their SQL on the smallest tables."""

from __future__ import annotations

import duckdb
import pytest

from deferview import queries as q
from deferview.workloads import COLUMNS

PICKED = [
    "bag_monus", "bag_max", "bag_wipe", "bag_null_equality", "bag_lookalikes", "past_view_w1", "future_view_w3", "log_churn_cancel", "compose_weak", "txn_normalise_strong",
    "delta_pre_monus", "delta_post_dedup", "delta_strong_nested", "delta_signed_selfjoin", "delta_signed_wipe", "delta_signed_theta", "delta_post_two_rules", "mv_combined_w13", "mv_empty_change_w1e", "mv_duplicate_puts_w1e", "policy_batched_updates", "mv_reopened_w1e", "redundant_rows_by_composition", "churn_rows_applied", "bug_join_literal", "bug_monus_literal", "bug_multi_table",
    "mv_immediate_w3", "mv_base_log_w4", "mv_view_delta_w10", "mv_combined_partial_first_w1", "mv_view_from_sql", "mv_after_partial_w1e", "policy_on_query", "base_restricted_ok", "base_selfmaint_w9", "base_transition_w2", "mv_agg_minmax", "stream_day_w1e",
]


def rows_of(frame):
    frame = frame[sorted(frame.columns)].astype(object)
    return sorted(tuple("NULL" if v is None or v != v else str(v) for v in r) for r in frame.values.tolist())


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in COLUMNS:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return con


@pytest.mark.parametrize("name", PICKED)
def test_query_equals_sql(spark, sf, duck, name):
    assert rows_of(q.QUERIES[name](spark, sf).toPandas()) == rows_of(duck.execute(q.SQL[name]).df())


ON_TABLES = ["bag_singleton_empty", "bag_null_equality", "bag_lookalikes", "bug_join_literal", "bug_monus_literal"]


@pytest.mark.parametrize("name", ON_TABLES)
def test_query_reads_a_given_table_and_equals_sql(spark, sf, duck, name):
    got = q.QUERIES[name](spark, sf)
    assert got.inputFiles()
    assert rows_of(got.toPandas()) == rows_of(duck.execute(q.SQL[name]).df())


def test_stream_of_all_24_hours_equals_sql(spark, sf, duck):
    got = rows_of(q.QUERIES["stream_whole_day_w1e"](spark, sf).toPandas())
    assert got == rows_of(duck.execute(q.SQL["stream_whole_day_w1e"]).df()) != rows_of(duck.execute(q.SQL["stream_day_w1e"]).df())


def test_naive_counts_differ_where_the_state_bug_bites(spark, sf):
    for name in ("bug_join_literal", "bug_monus_literal", "bug_join_tables", "bug_selfjoin"):
        got = {r.method: r.copies for r in q.QUERIES[name](spark, sf).collect()}
        assert got["dual"] == got["truth"] != got["naive"]


def test_every_query_but_timings_has_sql():
    assert set(q.QUERIES) - set(q.SQL) == {"overhead_and_downtime", "suspended_scan_slowdown", "work_rows"}
