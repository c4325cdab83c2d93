"""Two physical strategies for the nodes of a release, and the choice between them.

one_shot explodes whole paths and counts all nodes in one aggregation; rounds goes down level by level and drops the sets
of nodes that fail. The first costs distinct sets times path length in rows and two shuffles, the second a few shuffles
a round on a shrinking frontier. Both give the same nodes.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dpset.functions import cuts
from dpset.functions.taxonomy import Taxonomy
from dpset.operators.storage import stored

#: Exploded path rows up to which one aggregation over all nodes is preferred.
MOST_PATH_ROWS = 2_000_000_000


def choose(sets: DataFrame, tax: Taxonomy, has_state: bool = False) -> str:
    n = sets.agg(F.sum(F.size("items") * (tax.height - 1) + 1)).first()[0] or 0
    return "one_shot" if has_state or n <= MOST_PATH_ROWS else "rounds"


def prune(sets: DataFrame, tax: Taxonomy, theta: float = 0.0, order: str = "coarse_first") -> DataFrame:
    """The nodes of a one-shot partition on true counts, by the cheaper strategy."""
    return (one_shot if choose(sets, tax) == "one_shot" else rounds)(sets, tax, theta, order)


def one_shot(sets: DataFrame, tax: Taxonomy, theta: float = 0.0, order: str = "coarse_first") -> DataFrame:
    """node_key, depth, cnt of the nodes whose ancestors all hold theta records or more (true counts)."""
    path = F.posexplode(cuts.path(F.col("items"), tax, order)).alias("at", "p")
    walked = sets.select("items", "cnt", path).select("items", "cnt", "at", F.col("p.id").alias("node_key"), F.col("p.leaf").alias("leaf"))
    counts = stored(walked.groupBy("node_key", (F.col("at") + 1).alias("depth"), "leaf").agg(F.sum("cnt").alias("cnt")))
    # Only nodes that fail meet the paths. A semi join can't broadcast the paths, which look as small as the file of their sets.
    fails = counts.where(~F.col("leaf") & (F.col("cnt") < theta)).select("node_key")
    ends = walked.select("items", "at", "node_key").join(fails, "node_key", "left_semi").groupBy("items").agg(F.min("at").alias("end"))
    alive = sets.join(ends.hint("merge"), "items", "left").select("end", path).where("end IS NULL OR at <= end").select(F.col("p.id").alias("node_key")).distinct()
    return counts.join(alive, "node_key", "left_semi").select("node_key", "depth", "cnt")


def rounds(sets: DataFrame, tax: Taxonomy, theta: float = 0.0, order: str = "coarse_first") -> DataFrame:
    """The same, one expansion of every live node in each round; the frontier is written after each."""
    front = sets.select(F.array(F.lit(tax.root).cast("long")).alias("cut"), "items", "cnt")
    out, depth = None, 0
    while True:
        depth += 1
        split = cuts.next_split(F.col("cut"), tax, order)
        walked = stored(front.select(cuts.child_cut(F.col("cut"), split, F.col("items"), tax).alias("cut"), "items", "cnt").withColumn("node_key", cuts.node_id(F.col("cut"))))
        counts = walked.groupBy("node_key").agg(F.sum("cnt").alias("cnt"), F.first(cuts.is_leaf(F.col("cut"))).alias("leaf"))
        level = stored(counts.withColumn("depth", F.lit(depth)))
        out = level if out is None else out.unionByName(level)
        live = level.where(~F.col("leaf") & (F.col("cnt") >= theta)).select("node_key")
        front = stored(walked.join(live, "node_key", "left_semi").select("cut", "items", "cnt"))
        if front.isEmpty():
            return out.select("node_key", "depth", "cnt")


def expected_phantoms(fan_out: int, c1: float) -> float:
    """Empty children admitted per expansion, whatever the budget."""
    return (2**fan_out - 1) * math.exp(-math.sqrt(2) * c1) / 2
