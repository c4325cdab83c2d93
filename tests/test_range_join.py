"""Parts beyond the hundredth interval."""

import __spark_entry__ as entry


def test_no_part_is_lost(spark, tmp_path):
    keys = [0, 199, 200, 19_999, 20_000, 20_001, 123_456]
    spark.createDataFrame([(k, "b") for k in keys], "p_partkey bigint, p_brand string").write.parquet(f"{tmp_path}/part.parquet")
    got = entry.queries()["join_range_taxonomy"](spark, str(tmp_path)).collect()
    assert sorted((r["p_partkey"], r["node"]) for r in got) == [(k, k // 200) for k in keys]
