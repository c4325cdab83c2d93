"""Paths look as small as the file of their sets, so plans must be kept from broadcasting them."""

import pytest
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions.taxonomy import Taxonomy
from dpset.operators import series
from dpset.plans import partition
from dpset.sources import records


def broadcast_paths(spark, since):
    """Broadcasts of exploded rows in the plans of the executions from ``since`` on."""
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    runs, found = spark._jsparkSession.sharedState().statusStore().executionsList().iterator(), 0
    while runs.hasNext():
        run = runs.next()
        if run.executionId() < since:
            continue
        depths, cached = [], None
        for line in run.physicalPlanDescription().splitlines():
            at = len(line) - len(line.lstrip(" :+-"))
            depths, cached = [d for d in depths if d < at], cached if cached is not None and cached < at else None
            if "InMemoryRelation" in line or "Aggregate" in line:  # below are rows whose size is known, or that are not paths once they are broadcast
                cached = at
            if "BroadcastExchange" in line:
                depths.append(at)
            found += "Generate" in line and bool(depths) and cached is None
    return found


def next_execution(spark):
    spark.range(1).count()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    runs, last = spark._jsparkSession.sharedState().statusStore().executionsList().iterator(), 0
    while runs.hasNext():
        last = max(last, runs.next().executionId())
    return last + 1


@pytest.fixture
def sets(spark, sf):
    return series.stored(records.all_sets(spark, sf, "basket_brand"))


def test_static_releases_do_not_broadcast_paths(spark, sets):
    since = next_execution(spark)
    series.static_release(spark, sets, Taxonomy(25, 5), ReleaseConfig.exact()).count()
    assert broadcast_paths(spark, since) == 0


def test_pruning_does_not_broadcast_paths(spark, sets):
    since = next_execution(spark)
    partition.one_shot(sets, Taxonomy(25, 5), 5).write.format("noop").mode("overwrite").save()
    assert broadcast_paths(spark, since) == 0


def test_static_release_stops_below_failed_nodes(spark):
    """Items 0 and 1 share a parent that 2 of 12 records pass; a high threshold for inner nodes keeps their leaves out."""
    sets = spark.createDataFrame([([0], 1), ([1], 1), ([3, 4], 10)], "items array<int>, cnt bigint")
    cfg = ReleaseConfig.exact(c1=5 / 2**0.5 / 6)  # eps of inner nodes is 1/6 or less of a budget of 1: a threshold of 5 at the least
    nodes = series.run_step(spark, series.State(), sets, 0, 1.0, Taxonomy(9, 3), cfg.but(carry_held=False)).nodes
    assert [r["cut"] for r in nodes.where("leaf").collect()] == [[3, 4]]
    assert nodes.where(F.array_contains("cut", 0) | F.array_contains("cut", 1)).count() == 0
