"""Workloads as they are registered: all records, updates, methods and sizes; replays against the step-by-step ways."""

from pyspark.sql import functions as F

from dpset.catalogue import common, experiments
from dpset.config import ReleaseConfig
from dpset.operators import baselines, series, workloads
from dpset.operators.storage import stored
from dpset.plans.replay import Run, replay
from dpset.sources import records


def test_registered_settings():
    assert experiments.BOUNDS == (10, 30, 50) and experiments.BUDGETS == (0.5, 0.75, 1.0)
    assert experiments.WIDE.updates == 50 and experiments.universes(20_000) == (1_000, 2_000, 5_000, 10_000, 20_000)
    assert {r.method for r, _, _ in workloads.grid(50, (1.0,)).values()} == {"incremental", "refresh", "separate"}


def test_batches_hold_every_record(spark, sf):
    n = records.records(spark, sf, "basket_type").count()
    assert common.batches(spark, sf, "basket_type").agg(F.sum("cnt")).first()[0] == n
    assert common.all_sets(spark, sf, "basket_type").agg(F.sum("cnt")).first()[0] == n


def test_runtime_covers_all_records_and_updates(spark, sf):
    cfg = ReleaseConfig(eps=1, updates=3, c1=4.5, c2=4.5)
    rows = {r["method"]: r for r in workloads.runtime_by_size(spark, sf, "userday_bucket", 10, cfg, (9,)).collect()}
    n = records.records(spark, sf, "userday_bucket").count()
    assert all(r["records"] == n for r in rows.values()) and rows["incremental"]["taken"] == n < rows["refresh"]["taken"]


def found(release):
    return sorted((r["step"], tuple(r["items"]), round(r["noisy"], 6), r["copies"]) for r in release.select("step", "items", "noisy", "copies").collect())


def test_replay_equals_steps(spark, sf):
    """Multi-level, with sets that wait and empty nodes that noise admits."""
    cfg = ReleaseConfig(eps=4, updates=2)
    data, tax = stored(records.batches(spark, sf, "customer_type", 2)), records.taxonomy_of(spark, sf, "customer_type", 3)
    even = (4 / 3,) * 3
    out = stored(replay(spark, data, tax, cfg, [Run("i", "incremental", even), Run("r", "refresh", even), Run("s", "separate", even)]))
    own = {k: found(out.where(F.col("run") == k)) for k in "irs"}
    assert own["i"] == found(series.run(spark, data, tax, cfg).all_releases())
    assert own["r"] == found(baselines.full_refresh(spark, data, tax, cfg)) == found(replay(spark, data, tax, cfg, [Run("r", "refresh", even)], reread=True))
    assert own["s"] == found(baselines.separate_batches(spark, data, tax, cfg))
