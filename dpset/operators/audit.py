"""Checks of what a series has spent, on its stored tree."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dpset.functions import cuts
from dpset.operators.series import Series, items_of


def path_shares(series: Series) -> DataFrame:
    """items, share: the parts of a step's budget that the counts along the path of each known leaf cost, as stored nodes say."""
    leaves = series.nodes.where("leaf").select(items_of(F.col("cut")).alias("items"))
    walked = leaves.select("items", F.explode(cuts.path(F.col("items"), series.tax, series.cfg.order, series.cfg.secret)).alias("p")).select("items", F.col("p.id").alias("node_key"))
    return walked.join(series.nodes.select("node_key", "eps"), "node_key").groupBy("items").agg(F.sum("eps").alias("share"))


def paths_within(series: Series) -> DataFrame:
    """paths, least, most (share of a step's budget), spent (over all steps), within (the total budget)."""
    total = sum(series.spent.values())
    out = path_shares(series).agg(F.count(F.lit(1)).alias("paths"), F.round(F.min("share"), 9).alias("least"), F.round(F.max("share"), 9).alias("most"))
    return out.select("paths", "least", "most", F.round(F.col("most") * total, 9).alias("spent"), (F.col("most") * total <= series.cfg.eps + 1e-9).alias("within"))
