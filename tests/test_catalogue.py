"""Queries against SQL on the smallest data; the larger set is run by the driver."""

import pytest

import __spark_entry__ as entry

CHOSEN = [
    "records_basket_type", "records_userday_bucket", "records_doc_word", "records_user_type", "bounded_records", "steps_hash", "item_index", "taxonomy_nodes_f5", "cut_split_choice", "record_paths_brand", "path_alphas_brand",
    "laplace_keyed", "geometric_keyed", "sql_dp_laplace", "sql_cut_internal", "static_exact_brand", "static_pruned_brand", "static_pruned_rounds", "static_private_type", "baseline_flat", "update_exact_type", "update_growing_customers",
    "update_strict", "update_printed", "update_retain_off", "update_reuse_alpha", "update_theta_current", "phantoms_enumerated", "psum_range", "sql_psum_range", "baseline_separate_private", "baseline_refresh_halving", "privacy_audit",
    "workload_counters", "count_superset", "count_range", "count_large_workload", "relative_error", "error_by_step", "relative_error_by_u", "join_interval_events", "agg_cube", "win_range_frame", "fn_array", "io_text_transactions",
    "stream_tumbling", "stream_session", "stream_psum_store", "stream_release",
]


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_its_sql(spark, sf, same, name):
    same(entry.queries()[name](spark, sf), entry.oracle_sql()[name])


def test_every_sql_has_a_query_and_entry_runs(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() > 0


def test_scans_read_only_what_they_need(spark, sf):
    plan = entry.queries()["records_basket_type"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "l_extendedprice" not in plan and "CartesianProduct" not in plan
