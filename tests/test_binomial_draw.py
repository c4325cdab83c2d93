"""The sampler of wide fan-outs draws; it returns no constant."""

import pytest
from pyspark.sql import functions as F

from dpset.functions.noise import uniform
from dpset.operators.phantoms import binomial_count


@pytest.mark.parametrize("m, p", [(2**15 - 1, 0.03), (2**18 - 1, 0.03), (2**12, 0.5), (1, 0.3), (7, 0.01)])
def test_moments(spark, m, p):
    n = 400
    k = spark.range(n).select(binomial_count(lambda i: uniform("b", F.col("id"), i), F.lit(m), F.lit(p)).alias("k"))
    mean, variance = k.agg(F.avg("k"), F.var_samp("k")).first()
    assert mean == pytest.approx(m * p, abs=4 * (m * p * (1 - p) / n) ** 0.5)
    if m > 1000:
        assert variance == pytest.approx(m * p * (1 - p), rel=0.35)
