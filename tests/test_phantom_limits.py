"""No admitted phantom is dropped, and settings under which they multiply are refused."""

import inspect

import pytest

from dpset.config import ReleaseConfig
from dpset.functions.budget import critical_c
from dpset.functions.taxonomy import Taxonomy
from dpset.operators import series


def test_settings_below_the_critical_threshold_are_refused(spark):
    wide = Taxonomy(100, 10)
    none = spark.createDataFrame([], "items array<int>, cnt bigint")
    with pytest.raises(ValueError, match="critical"):
        series.Series(spark, wide, ReleaseConfig())
    with pytest.raises(ValueError, match="critical"):
        series.static_release(spark, none, wide, ReleaseConfig())
    series.Series(spark, wide, ReleaseConfig(c1=critical_c(10) + 0.1))
    series.Series(spark, wide, ReleaseConfig.exact())
    series.Series(spark, Taxonomy(6, 6), ReleaseConfig())  # one level: only leaves


def test_every_admitted_phantom_is_stored(spark):
    assert not hasattr(ReleaseConfig(), "max_phantoms_per_step") and ".limit(" not in inspect.getsource(series)


@pytest.mark.parametrize("noise", ["laplace", "geometric"])
def test_samplers_have_one_distribution(spark, noise):
    """How many empty children pass, and their mean count, by enumeration and by the binomial draw."""
    from pyspark.sql import functions as F

    from dpset.functions.taxonomy import LEVEL
    from dpset.operators.phantoms import absent_children

    tax = Taxonomy(8, 8)
    parents = spark.range(150).select(F.concat(F.lit("p"), "id").alias("node_key"), F.array(F.lit(LEVEL)).alias("cut"), F.lit(0).alias("depth"), F.lit(1).cast("long").alias("n_internal"), F.lit(0.5).alias("rest"), F.lit(False).alias("was"))
    none = spark.createDataFrame([], "node_key string")
    got = {}
    for kind in ("enumerate", "binomial"):
        cfg = ReleaseConfig(eps=0.7, noise=noise, phantoms=kind)
        # Enumerated draws are keyed by child, which all these parents share: one parent under many secrets.
        frames = [absent_children(parents.where("node_key = 'p1'"), none, i, 0.7, tax, cfg).select("nc") for i in range(25)] if kind == "enumerate" else [absent_children(parents, none, 0, 0.7, tax, cfg).select("nc")]
        rows = series.union(frames).agg(F.count(F.lit(1)), F.avg("nc")).first()
        got[kind] = (rows[0] / (25 if kind == "enumerate" else 150), rows[1])
    assert got["binomial"][0] == pytest.approx(got["enumerate"][0], rel=0.25) and got["binomial"][1] == pytest.approx(got["enumerate"][1], rel=0.15)


def test_masks_are_distinct_and_complete(spark):
    from pyspark.sql import functions as F

    from dpset.functions.noise import uniform
    from dpset.operators.phantoms import distinct_masks

    rows = spark.range(300).select(distinct_masks(F.lit(31).cast("long"), (F.col("id") % 32).cast("long"), lambda i: uniform("m", F.col("id"), i)).alias("x"), (F.col("id") % 32).alias("k")).where("k > 0")
    assert rows.where("size(x) <> k OR size(array_distinct(x)) <> k OR array_min(x) < 1 OR array_max(x) > 31").count() == 0
