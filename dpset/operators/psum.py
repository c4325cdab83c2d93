"""Noisy sums of a node's counts over ranges of steps."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dpset.functions import cuts
from dpset.functions.taxonomy import Taxonomy


def by_items(counts: DataFrame) -> DataFrame:
    """The counts of leaves by itemset: step, items, nc, alpha."""
    return counts.select("step", F.transform("cut", lambda c: cuts.ordinal_of(c).cast("int")).alias("items"), "nc", "alpha")


def prefix(counts: DataFrame, key: str = "node_key") -> DataFrame:
    """counts (step, key, nc) with psum: the sum of steps 0 to step."""
    return counts.select("step", key, "nc").withColumn("psum", F.sum("nc").over(Window.partitionBy(key).orderBy("step").rowsBetween(Window.unboundedPreceding, 0)))


def between(counts: DataFrame, m: int, n: int, key: str = "node_key") -> DataFrame:
    """The sum over steps m to n, both included, as the difference of the prefixes of n and of m - 1."""
    if not 0 <= m <= n:
        raise ValueError("steps must satisfy 0 <= m <= n")
    upto = lambda last: F.coalesce(F.max(F.when(F.col("step") <= last, F.struct("step", "psum")))["psum"], F.lit(0.0))
    return prefix(counts, key).where(F.col("step") <= n).groupBy(key).agg((upto(n) - upto(m - 1)).alias("psum"))


def by_cut(release: DataFrame, cut: Column, tax: Taxonomy) -> DataFrame:
    """What published leaves say about a generalized cut: noisy counts of the itemsets that it covers, by step."""
    return release.where(cuts.generalizes(cut, F.col("items"), tax)).groupBy("step").agg(F.sum("noisy").alias("noisy"), F.sum("copies").alias("copies"))
