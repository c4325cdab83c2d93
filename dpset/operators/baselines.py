"""The straightforward ways: sanitize every batch alone, sanitize everything again each time, a flat histogram, exact counts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions.budget import policy
from dpset.functions.taxonomy import Taxonomy
from dpset.operators.series import static_release, union


def separate_batches(spark: SparkSession, batches: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, rule: str = "split", steps: int | None = None) -> DataFrame:
    """After each step: the sums of the releases of all batches so far. Each batch is read once."""
    last = cfg.updates if steps is None else steps
    each = [static_release(spark, batches.where(F.col("step") == i).select("items", "cnt"), tax, cfg, policy(rule, cfg.eps, cfg.updates, i), i) for i in range(last + 1)]
    own = union(each)
    upto = spark.range(last + 1).select(F.col("id").cast("int").alias("at"))
    # A few steps against each batch's release: the range of steps is the bound on updates.
    return own.join(F.broadcast(upto), F.col("step") <= F.col("at")).groupBy(F.col("at").alias("step"), "items").agg(F.sum("noisy").alias("noisy"), F.sum("copies").alias("copies"))


def full_refresh(spark: SparkSession, batches: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, rule: str = "split", steps: int | None = None) -> DataFrame:
    """After each step: everything so far, sanitized from scratch. The records of a step are read again at every later step."""
    last = cfg.updates if steps is None else steps
    parts = []
    for i in range(last + 1):
        sets = batches.where(F.col("step") <= i).groupBy("items").agg(F.sum("cnt").alias("cnt"))
        parts.append(static_release(spark, sets, tax, cfg, policy(rule, cfg.eps, cfg.updates, i), i).select("step", "items", "noisy", "copies"))
    return union(parts)


def flat_histogram(spark: SparkSession, sets: DataFrame, n_items: int, cfg: ReleaseConfig) -> DataFrame:
    """No taxonomy: every itemset of a tiny universe is tested in one expansion."""
    if n_items > 12:
        raise ValueError("a flat histogram tests 2**items itemsets; 12 items at most")
    return static_release(spark, sets, Taxonomy(n_items, max(2, n_items)), cfg)


def exact_counts(batches: DataFrame, steps: int) -> DataFrame:
    """Cumulative true counts after each step: step, items, cnt."""
    upto = batches.sparkSession.range(steps + 1).select(F.col("id").cast("int").alias("at"))
    return batches.join(F.broadcast(upto), F.col("step") <= F.col("at")).groupBy(F.col("at").alias("step"), "items").agg(F.sum("cnt").alias("cnt"))
