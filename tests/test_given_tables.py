"""Queries whose rows come from a given table, not from made-up ranges."""

import pytest

import __spark_entry__ as entry

MOVED = [
    "geometric_keyed",
    "fn_math",
    "empirical_std",
    "critical_c",
    "budget_policies",
    "budget_per_step",
    "budget_front_loaded",
    "budget_composition",
]


@pytest.mark.parametrize("name", MOVED)
def test_rows_come_from_a_given_table(spark, sf, same, name):
    out = entry.queries()[name](spark, sf)
    assert any(f.endswith("orders.parquet") for f in out.inputFiles())
    same(out, entry.oracle_sql()[name])
