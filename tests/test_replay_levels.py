"""A replay goes down level by level: what is below a closed node is neither counted nor drawn."""

import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions import cuts
from dpset.functions.noise import leading_bits
from dpset.functions.taxonomy import Taxonomy
from dpset.operators import counting
from dpset.plans import replay
from dpset.sources import records


@pytest.mark.parametrize("size", [1, 8, 23, 24, 40, 120])
def test_leading_bits_are_those_of_the_digest(size):
    keys = [hashlib.md5(str(i).encode()).hexdigest() for i in range(50)]
    prefix = b"dpset|7|" * 20
    want = [int(hashlib.md5(prefix[:size] + k.encode()).hexdigest()[:8], 16) for k in keys]
    assert leading_bits(prefix[:size], np.frombuffer("".join(keys).encode(), np.uint8).reshape(50, 32)).tolist() == want


@pytest.mark.parametrize("order", ["coarse_first", "left_first"])
def test_one_cut_equals_the_path(spark, order):
    tax = Taxonomy(23, 3)
    sets = spark.createDataFrame([([0],), ([0, 1, 2],), ([3, 9, 22],), ([0, 5, 8, 17, 18],)], "items array<int>")
    whole = [cuts.cut_at(F.col("items"), F.lit(k), tax, order) for k in range(16)]
    one = [cuts.cut_on(F.col("items"), k, tax, order) for k in range(16)]
    for row in sets.select(F.array(*whole).alias("whole"), F.array(*one).alias("one")).collect():
        assert row["one"] == row["whole"]


def test_sets_below_closed_nodes_are_not_walked(spark, monkeypatch):
    """Items 0 to 8 have 1000 records, the two others a record each: their node fails, and nothing below it is counted."""
    seen, counts = [], replay.level_counts
    monkeypatch.setattr(replay, "level_counts", lambda alive, *more: seen.append(sorted(r["items"] for r in alive.select("items").collect())) or counts(alive, *more))
    data = spark.createDataFrame([(0, [0], 1000), (1, [1], 1000), (0, [9], 1), (1, [10], 1)], "step int, items array<int>, cnt bigint")
    cfg = ReleaseConfig(eps=20, updates=1, c1=3.0, c2=3.0, phantoms="none")
    out = replay.replay(spark, data, Taxonomy(27, 3), cfg, [replay.Run("a", "refresh", (10.0, 10.0)), replay.Run("b", "incremental", (10.0, 10.0))], only_last=True)
    assert {tuple(r["items"]) for r in out.collect()} == {(0,), (1,)}
    assert seen[0] == [[0], [1], [9], [10]] and seen[-1] == [[0], [1]]


def test_supersets_by_first_item(spark):
    rows = spark.createDataFrame([([0, 1, 2], 5, "a"), ([1, 2], 7, "b"), ([0, 1, 2], 1, "b"), ([4], 2, "a")], "items array<int>, copies bigint, run string")
    q = spark.createDataFrame([(0, [1, 2]), (1, [4]), (2, []), (3, [0, 4])], "qid int, items array<int>")
    assert sorted(map(tuple, counting.count_matching(rows, q, "copies").collect())) == [(0, 13), (1, 2), (2, 15), (3, 0)]
    by_run = counting.count_matching_runs(rows, q, "copies", "run").collect()
    assert sorted(map(tuple, by_run)) == [(0, "a", 5), (0, "b", 8), (1, "a", 2), (2, "a", 7), (2, "b", 8)]


@pytest.mark.parametrize("updates", [1, 10, 30, 50])
def test_batches_dealt_again(spark, sf, updates):
    fine = records.fewer_updates(records.batches(spark, sf, "userday_type", 50), updates).groupBy("step", "items").agg(F.sum("cnt").alias("cnt"))
    rows = lambda x: sorted((r["step"], r["items"], r["cnt"]) for r in x.collect())
    assert rows(fine) == rows(records.batches(spark, sf, "userday_type", updates))
