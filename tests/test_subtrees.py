"""Subtrees that are walked in one task equal the levels of Spark, and take few jobs."""

import pytest
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions.taxonomy import Taxonomy
from dpset.operators.storage import stored
from dpset.plans import replay

EVEN = (2.0,) * 4
RUNS = [replay.Run("i", "incremental", EVEN), replay.Run("r", "refresh", (3.0, 1.5, 1.0, 0.5)), replay.Run("s", "separate", EVEN)]


def data(spark):
    n = F.col("id")
    items = F.array_sort(F.array_distinct(F.array(*[(F.pmod(F.hash(n % 90, F.lit(k)), F.lit(23))).cast("int") for k in range(3)])))
    return stored(spark.range(600).select((n % 4).cast("int").alias("step"), items.alias("items"), (1 + 200 * (n % 90 < 6).cast("long")).alias("cnt")))


def found(out):
    return sorted((r["run"], r["step"], tuple(r["items"]), round(r["noisy"], 6), r["copies"]) for r in out.collect())


@pytest.mark.parametrize(("reread", "only_last", "phantoms"), [(False, False, "enumerate"), (False, True, "none"), (True, False, "enumerate")])
def test_subtrees_equal_levels(spark, monkeypatch, reread, only_last, phantoms):
    cfg = ReleaseConfig(eps=8, updates=3, c1=1.8, c2=1.8, phantoms=phantoms)
    runs = RUNS[1:2] if reread else RUNS
    calls, counts = [], replay.level_counts
    monkeypatch.setattr(replay, "level_counts", lambda *a: calls.append(1) or counts(*a))
    go = lambda: found(replay.replay(spark, data(spark), Taxonomy(23, 3), cfg, runs, reread, only_last))
    whole = go()
    few = len(calls)
    monkeypatch.setattr(replay, "_MOST_HELD", -1)  # no node is small
    calls.clear()
    by_bits = go()
    assert 0 < few <= 4 < len(calls)
    monkeypatch.setattr(replay, "_MOST_CHILDREN", 0)  # levels by expressions
    assert whole == by_bits == go() and len(whole) > 20


def test_batches_are_not_written_again(spark, monkeypatch):
    """Sets below closed nodes only: no table of sets is made."""
    made, kept = [], replay.kept
    monkeypatch.setattr(replay, "kept", lambda df: made.append(1) or kept(df))
    cfg = ReleaseConfig(eps=0.1, updates=3, c1=9.0, c2=9.0, phantoms="none")
    assert not found(replay.replay(spark, data(spark), Taxonomy(23, 3), cfg, [replay.Run("s", "separate", (0.001,) * 4)], only_last=True))
    assert not made
