"""What a series keeps: restarts, other settings, other first releases, budgets along stored paths."""

import pytest
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions.budget import UpdateRefused
from dpset.functions.taxonomy import Taxonomy
from dpset.operators import audit, baselines, series
from dpset.operators.storage import shared_dir

SIX = Taxonomy(6, 3)
SETS = [(0, [0, 1], 50), (0, [4], 40), (0, [1, 3, 5], 3), (1, [1, 3, 5], 60), (1, [2], 30), (2, [0, 1], 5)]
CFG = ReleaseConfig(eps=3, updates=2)


def batch(spark, step):
    return spark.createDataFrame([(i, n) for s, i, n in SETS if s == step], "items array<int>, cnt long")


def found(release):
    return sorted((tuple(r["items"]), round(r["noisy"], 9)) for r in release.collect())


def test_restart_and_replay(spark):
    folder = shared_dir(spark)
    first = series.Series(spark, SIX, CFG, folder)
    want = [found(first.apply(i, batch(spark, i))) for i in (0, 1)]
    again = series.Series(spark, SIX, CFG, folder)
    assert found(again.releases[0]) == want[0] and found(again.apply(1, batch(spark, 2))) == want[1]  # a replay changes nothing
    third = again.apply(2, batch(spark, 2))
    straight = series.Series(spark, SIX, CFG)
    assert found(third) == [found(straight.apply(i, batch(spark, i))) for i in (0, 1, 2)][-1]
    with pytest.raises(UpdateRefused):
        again.apply(3, batch(spark, 2))
    with pytest.raises(ValueError, match="other settings"):
        series.Series(spark, SIX, CFG.but(eps=4), folder)
    with pytest.raises(UpdateRefused):
        again.delete(2, batch(spark, 2))


def test_a_step_that_was_begun_is_made_again(spark):
    folder = shared_dir(spark)
    own = series.Series(spark, SIX, CFG, folder)
    spark.range(3).write.parquet(f"{folder}/step-0/part-0")  # what a lost driver left
    other = series.Series(spark, SIX, CFG)
    assert found(own.apply(0, batch(spark, 0))) == found(other.apply(0, batch(spark, 0)))


def test_another_first_sanitizer(spark):
    def flat(spark, sets, tax, cfg, eps):
        return baselines.flat_histogram(spark, sets, tax.n, cfg.but(eps=eps)).select("items", "noisy")

    own = series.Series(spark, SIX, CFG, initial=flat)
    assert found(own.apply(0, batch(spark, 0))) == sorted((i, n) for i, n in found(baselines.flat_histogram(spark, batch(spark, 0), 6, CFG.but(eps=1.0))))
    own.apply(1, batch(spark, 1))
    assert own.held.agg(F.sum("cnt")).first()[0] is None or own.held.agg(F.sum("cnt")).first()[0] >= 0


def test_paths_cost_one_step_each(spark):
    own = series.Series(spark, SIX, CFG)
    for i in range(3):
        own.apply(i, batch(spark, i))
    row = audit.paths_within(own).first()
    assert row["paths"] > 0 and row["least"] == row["most"] == pytest.approx(1.0) and row["within"]
    counters = {r["step"]: r for r in own.counters().collect()}
    assert set(counters) == {0, 1, 2} and all(r["mb"] > 0 for r in counters.values())
