"""Children that hold no record but whose noise passes the threshold.

``enumerate`` draws a noisy zero for every absent child (exact, 2**children a node); ``binomial`` draws how many pass and
which, with counts above the threshold as the noise's tail gives them. Both have the same distribution.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions import cuts
from dpset.functions.noise import draw, uniform
from dpset.functions.taxonomy import Taxonomy

#: Expected admitted children of one part of a draw: (1 - p)**size stays above exp(-360), far from underflow.
PART = 256


def _described(rows: DataFrame, eps: float, tax: Taxonomy, cfg: ReleaseConfig) -> DataFrame:
    """Child columns of rows with parent_key, p_cut, p_depth, p_n, p_rest, was (established before this step), split, mask."""
    out = rows.withColumn("cut", cuts.mask_cut(F.col("p_cut"), F.col("split"), F.col("mask"), tax))
    out = out.withColumn("n_internal", cuts.internal_total(F.col("cut"), tax)).withColumn("leaf", F.col("n_internal") == 0).withColumn("node_key", cuts.node_id(F.col("cut"))).withColumn("depth", F.col("p_depth") + 1)
    out = out.withColumn("eps", F.when(F.col("leaf"), 0.5 + F.col("p_rest")).otherwise(F.col("p_rest") / F.col("p_n"))).withColumn("rest", F.when(F.col("leaf"), 0.0).otherwise(F.col("p_rest") * (1 - 1 / F.col("p_n"))))
    alpha = F.col("eps") * F.lit(eps)
    if cfg.reuse_alpha:
        alpha = F.when(F.col("leaf") & F.coalesce("was", F.lit(False)), F.lit(1.0) * eps).otherwise(alpha)
    out = out.withColumn("alpha", alpha)
    scale = lambda c: F.lit(math.sqrt(2.0) * c * cfg.sensitivity) / F.col("alpha")
    return out.withColumn("theta", F.when(F.col("leaf"), scale(cfg.c2)).otherwise(scale(cfg.c1)))


def absent_children(parents: DataFrame, present: DataFrame, step: int, eps: float, tax: Taxonomy, cfg: ReleaseConfig) -> DataFrame:
    """parents: node_key, cut, depth, n_internal, rest, was of expanded nodes; present: node_key of children that are counted already."""
    rows = parents.where("n_internal > 0").select(F.col("node_key").alias("parent_key"), F.col("cut").alias("p_cut"), F.col("depth").alias("p_depth"), F.col("n_internal").alias("p_n"), F.col("rest").alias("p_rest"), "was", cuts.next_split(F.col("cut"), tax, cfg.order, cfg.secret).alias("split"))
    rows = rows.withColumn("masks", F.call_function("shiftleft", F.lit(1).cast("long"), F.size(cuts.children(F.col("split"), tax))) - 1)
    if cfg.phantoms == "binomial":
        return binomial(rows, present, step, eps, tax, cfg)
    each = _described(rows.withColumn("mask", F.explode(F.sequence(F.lit(1).cast("long"), "masks"))), eps, tax, cfg)
    each = each.join(present.select("node_key"), "node_key", "left_anti")
    noise = draw(cfg.noise, uniform(cfg.secret, F.lit(str(step)), F.col("node_key")), F.lit(cfg.sensitivity) / F.col("alpha"))
    return each.withColumn("nc", noise).where("nc >= theta")


def _inverse(u: Column, m: Column, p: Column) -> Column:
    """Inverse distribution function of Binomial(m, p): the probabilities of 0, 1, 2, ... are added until they reach u."""
    start = F.struct(F.lit(0).cast("long").alias("k"), F.exp(m * F.log1p(-p)).alias("mass"), F.exp(m * F.log1p(-p)).alias("sum"))

    def add(acc: Column, i: Column) -> Column:
        mass = acc["mass"] * (m - i + 1) / i * p / (1 - p)
        more = acc["sum"] < u
        return F.struct(F.when(more, i).otherwise(acc["k"]).alias("k"), F.when(more, mass).otherwise(acc["mass"]).alias("mass"), F.when(more, acc["sum"] + mass).otherwise(acc["sum"]).alias("sum"))

    # Beyond this the tail is below exp(-85), far under the 52 bits of u.
    last = F.least(m, F.ceil(m * p + 12 * F.sqrt(m * p) + 60)).cast("long")
    return F.when(m > 0, F.aggregate(F.sequence(F.lit(1).cast("long"), F.greatest(last, F.lit(1).cast("long"))), start, add)["k"]).otherwise(F.lit(0).cast("long"))


def binomial_count(draw: Callable[[Column], Column], m: Column, p: Column) -> Column:
    """A draw of Binomial(m, p), p at most 1/2, as the sum of independent parts of at most PART expected each; draw(i) is the uniform of part i."""
    m = m.cast("long")
    parts = F.greatest(F.ceil(m * p / PART), F.lit(1)).cast("long")
    size = lambda i: F.floor(m / parts).cast("long") + (i <= m % parts).cast("long")
    return F.aggregate(F.sequence(F.lit(1).cast("long"), parts), F.lit(0).cast("long"), lambda acc, i: acc + _inverse(draw(i), size(i), p))


def tail_share(noise: str, rate: Column, theta: Column) -> Column:
    """The probability that noise of scale 1 / rate reaches theta (above 0)."""
    if noise == "geometric":
        return F.exp(-rate * F.ceil(theta)) / (1 + F.exp(-rate))
    return F.exp(-rate * theta) / 2


def binomial(rows: DataFrame, present: DataFrame, step: int, eps: float, tax: Taxonomy, cfg: ReleaseConfig) -> DataFrame:
    """Inner and leaf children have other budgets, so they are drawn apart.

    A parent's last inner node has only leaf children, any other only inner ones: a child is a leaf exactly when no other
    inner node is left and the split is on level 1, hence all children of a parent share one budget and threshold.
    """
    from dpset.operators.storage import stored

    counted = present.select("node_key").distinct()
    first = _described(rows.withColumn("mask", F.lit(1).cast("long")), eps, tax, cfg)
    # Children already counted are found by their own parent's cut: all masks of one parent give the cut without its split.
    p = tail_share(cfg.noise, F.col("alpha") / cfg.sensitivity, F.col("theta"))
    drawn = first.withColumn("k", binomial_count(lambda i: uniform(cfg.secret, F.lit(str(step)), F.lit("phantoms"), F.col("parent_key"), i), F.col("masks"), p))
    picks = stored(drawn.where("k > 0").select("parent_key", "p_cut", "p_depth", "p_n", "p_rest", "was", "split", "masks", "k"))
    # k distinct masks in a keyed order; a counted child among them is no phantom (it has its own noise), which thins k of all masks to the absent ones.
    masks = distinct_masks(F.col("masks"), F.col("k"), lambda i: uniform(cfg.secret, F.lit(str(step)), F.lit("mask"), F.col("parent_key"), i))
    each = _described(picks.withColumn("mask", F.explode(masks)), eps, tax, cfg).join(counted, "node_key", "left_anti")
    u = uniform(cfg.secret, F.lit(str(step)), F.lit("tail"), F.col("node_key"))
    if cfg.noise == "geometric":
        # Given that whole-number noise reaches the threshold, what it exceeds the next whole number by is geometric.
        return each.withColumn("nc", F.ceil("theta") + F.floor(F.log(u) * F.col("alpha") / -F.lit(cfg.sensitivity)))
    return each.withColumn("nc", F.col("theta") - F.log(u) * F.lit(cfg.sensitivity) / F.col("alpha"))


def distinct_masks(m: Column, k: Column, u: Callable[[Column], Column]) -> Column:
    """k distinct numbers of 1..m, all choices alike: the j-th pick is a number up to m - k + j, or m - k + j itself if that was picked before."""

    def pick(acc: Column, j: Column) -> Column:
        top = m - k + j
        x = (F.floor(u(j) * top) + 1).cast("long")
        return F.array_append(acc, F.when(F.array_contains(acc, x), top).otherwise(x))

    return F.aggregate(F.sequence(F.lit(1).cast("long"), k), F.array().cast("array<bigint>"), pick)
