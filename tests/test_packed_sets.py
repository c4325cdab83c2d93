"""Sets go to their children in few rows, small universes are collected as bits, and a replay's result needs no join."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions.noise import uniforms
from dpset.functions.taxonomy import Taxonomy
from dpset.plans import replay, subtrees
from dpset.sources import records


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_a_row_for_each_child():
    tax, rng = Taxonomy(23, 3), np.random.default_rng(5)
    sets = [sorted(rng.choice(23, 1 + k % 4, replace=False).tolist()) for k in range(300)]
    whole = pa.record_batch([pa.array(sets, pa.list_(pa.int32())), pa.array([k % 5 for k in range(300)], pa.int32()), pa.array([k + 1 for k in range(300)], pa.int64())], names=["items", "step", "cnt"])
    # Sliced batches, as they come in several.
    out = list(subtrees.packed(iter([whole.slice(0, 70), whole.slice(70, 0), whole.slice(70)]), tax))
    rows = pa.Table.from_batches(out)
    assert rows.num_rows == len({tuple(r.values()) for r in rows.select(["parent_key", "mask"]).to_pylist()}) <= 7
    keys, again = [str(m) for m in rows.column("mask").to_pylist()], []
    named = pa.table([pa.array(keys), pa.array([[tax.root]] * len(keys), pa.list_(pa.int64())), *(rows.column(k) for k in subtrees.SETS)], names=["node_key", "cut", *subtrees.SETS])
    for batch in subtrees.unpacked(iter(named.combine_chunks().to_batches(max_chunksize=2))):
        again += batch.to_pylist()
    assert sorted((r["items"], r["step"], r["cnt"]) for r in again) == sorted((s, k % 5, k + 1) for k, s in enumerate(sets))
    for r in again:  # of 23 items, 9 are below each child of the root
        assert int(r["node_key"]) == sum({1 << x // 9 for x in r["items"]})


@pytest.mark.parametrize("size", [0, 3, 8, 9, 23, 64])
def test_uniforms_are_those_of_the_digest(size):
    import hashlib

    keys = [hashlib.md5(str(i).encode()).hexdigest() for i in range(20)]
    want = [(int(hashlib.md5(b"q" * size + k.encode()).hexdigest()[:13], 16) + 0.5) / (1 << 52) for k in keys]
    assert uniforms(b"q" * size, np.frombuffer("".join(keys).encode(), np.uint8).reshape(20, 32)).tolist() == want


@pytest.mark.parametrize("n", [3, 64, 65])
def test_records_as_bits_equal_sets(spark, n):
    index = spark.range(n).select(F.col("id").cast("int").alias("idx"), F.col("id").cast("string").alias("item"))
    pairs = [("a", "0"), ("a", str(n - 1)), ("a", "0"), ("b", "2"), ("c", "none"), ("b", None), ("c", "1")]
    out = records.from_pairs(spark.createDataFrame(pairs, "rid string, item string"), index)
    assert {r["rid"]: r["items"] for r in out.collect()} == {"a": [0, n - 1], "b": [2], "c": [1]}
    assert ("ObjectHashAggregate" in plan(out)) == (n > 64)
    other = records.from_pairs(spark.createDataFrame(pairs, "rid string, item string"), index, "other")
    assert {r["rid"]: r["items"] for r in other.collect()}["c"] == [1, n]


def test_a_result_without_joins(spark):
    data = spark.createDataFrame([(0, [0], 1000), (1, [1], 1000)], "step int, items array<int>, cnt bigint")
    out = replay.replay(spark, data, Taxonomy(9, 3), ReleaseConfig(eps=20, updates=1, c1=3.0, c2=3.0, phantoms="none"), [replay.Run("a", "refresh", (10.0, 10.0)), replay.Run("b", "separate", (10.0, 10.0))])
    assert "Join" not in plan(out)
    assert {(r["run"], r["step"], tuple(r["items"])) for r in out.collect()} == {("a", 0, (0,)), ("a", 1, (0,)), ("a", 1, (1,)), ("b", 0, (0,)), ("b", 1, (0,)), ("b", 1, (1,))}
