"""Static releases without noise: groups in tasks equal the whole paths, shuffle no path rows, and stop below failed nodes."""

import pytest
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions.taxonomy import Taxonomy
from dpset.operators import series
from dpset.operators.storage import stored
from dpset.plans import tries


def data(spark, n):
    k = F.col("id")
    item = lambda i: F.pmod(F.hash(k % 700, F.lit(i)), F.when(k % 5 == 0, n).otherwise(min(n, 7))).cast("int")
    items = F.array_sort(F.array_distinct(F.slice(F.array(*[item(i) for i in range(6)]), F.lit(1), (1 + k % 6).cast("int"))))
    return stored(spark.range(2000).select(items.alias("items"), (1 + k % 3).alias("cnt")))


def found(release):
    return sorted((tuple(r["items"]), r["noisy"], r["copies"]) for r in release.collect())


@pytest.mark.parametrize(("n", "fan_out", "c"), [(101, 10, 0.7), (40, 40, 12.0), (23, 3, 0.0)])
def test_groups_equal_whole_paths(spark, monkeypatch, n, fan_out, c):
    tax, sets, cfg = Taxonomy(n, fan_out), data(spark, n), ReleaseConfig.exact(eps=3, c1=c, c2=c)
    state = series.run_step(spark, series.State(), sets, 0, 3, tax, cfg.but(carry_held=False))
    want = found(series.publish(state.nodes, 0, cfg))
    distinct = sets.select("items").distinct().count()
    assert len(want) == distinct if c == 0 else 0 < len(want) < distinct
    for held in (20_000, 300, 1):  # one group, some of them large, all large down to the sets
        monkeypatch.setattr(series, "LEAST_HELD_ITEMS", held)
        monkeypatch.setattr(series, "MOST_HELD_ITEMS", held)
        monkeypatch.setattr(tries, "ITEMS_TOGETHER", held)
        assert found(series.static_release(spark, sets, tax, cfg)) == want


def test_paths_are_not_written(spark, monkeypatch):
    """Only leaves and the nodes above the groups are rows."""
    made, kept = [], series.stored
    monkeypatch.setattr(series, "stored", lambda df: made.append(kept(df)) or made[-1])
    monkeypatch.setattr(series, "run_step", None)
    sets = data(spark, 101)
    series.static_release(spark, sets, Taxonomy(101, 10), ReleaseConfig.exact())
    assert 0 < sum(df.count() for df in made) < 1.1 * sets.count()


def test_no_sets(spark):
    none = spark.createDataFrame([([], 3)], "items array<int>, cnt bigint")
    assert not found(series.static_release(spark, none, Taxonomy(9, 3), ReleaseConfig.exact()))
