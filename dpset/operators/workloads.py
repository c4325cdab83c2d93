"""Experiment workloads: error over budgets and bounds, runtime over the number of records and the size of the universe."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions.budget import policy
from dpset.functions.taxonomy import Taxonomy
from dpset.operators import counting
from dpset.operators.storage import stored
from dpset.plans.replay import METHODS, Run, replay
from dpset.sources import records as R

POLICIES = ("split", "full", "halving", "telescoping")


def grid(updates: int, budgets: tuple[float, ...], policies: tuple[str, ...] = POLICIES) -> dict[str, tuple[Run, str, float]]:
    """Runs by name: the incremental method (whose bound is known: even parts), and both baselines under each policy; with policy and eps."""
    out = {}
    for eps in budgets:
        even = tuple(policy("split", eps, updates, i) for i in range(updates + 1))
        out[f"incremental|split|{eps}"] = (Run(f"incremental|split|{eps}", "incremental", even), "split", eps)
        for method in ("refresh", "separate"):
            for rule in policies:
                name = f"{method}|{rule}|{eps}"
                out[name] = (Run(name, method, tuple(policy(rule, eps, updates, i) for i in range(updates + 1))), rule, eps)
    return out


def error_grid(spark: SparkSession, data: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, queries: DataFrame, updates: int, budgets: tuple[float, ...], policies: tuple[str, ...] = POLICIES) -> DataFrame:
    """method, policy, eps, updates, mean_error, published (share of the records): after the last update, over all records.

    One replay for all runs: the counts of the tree are made once.
    """
    runs = grid(updates, budgets, policies)
    settings = F.broadcast(spark.createDataFrame([(n, r.method, p, float(e), updates) for n, (r, p, e) in runs.items()], "run string, method string, policy string, eps double, updates int"))
    released = stored(replay(spark, data, tax, cfg, [r for r, _, _ in runs.values()], only_last=True))
    truth = data.where(F.col("step") <= updates).select("items", "cnt")
    n = truth.agg(F.sum("cnt")).first()[0] or 0
    want = stored(counting.count_matching(truth, queries, "cnt"))
    # An itemset meets the queries once, not once for each run that publishes it.
    found = counting.count_matching_runs(released, queries, "copies", "run")
    # A run that publishes nothing answers 0 everywhere.
    every = settings.select("run").join(F.broadcast(want.select("qid", F.col("answer").alias("t")))).join(found, ["run", "qid"], "left")
    error = F.abs(F.coalesce("answer", F.lit(0)) - F.col("t")) / F.greatest(F.col("t"), F.lit(0.001 * n))
    mean = every.groupBy("run").agg(F.avg(error).alias("mean_error"))
    share = released.groupBy("run").agg((F.sum("copies") / F.lit(float(max(n, 1)))).alias("published"))
    return settings.join(mean, "run").join(share, "run", "left").select("method", "policy", "eps", "updates", "mean_error", F.coalesce("published", F.lit(0.0)).alias("published"))


def errors_by_step(spark: SparkSession, data: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, queries: DataFrame) -> DataFrame:
    """method, step, mean_error of the incremental method and both baselines, at equal known bounds, after each step."""
    even = tuple(policy("split", cfg.eps, cfg.updates, i) for i in range(cfg.updates + 1))
    released = stored(replay(spark, data, tax, cfg, [Run(m, m, even) for m in METHODS]))
    upto = spark.range(cfg.updates + 1).select(F.col("id").cast("int").alias("at"))
    truth = stored(data.join(F.broadcast(upto), F.col("step") <= F.col("at")).groupBy(F.col("at").alias("step"), "items").agg(F.sum("cnt").alias("cnt")))
    floors = truth.groupBy("step").agg((0.001 * F.sum("cnt")).alias("floor"))
    want = counting.count_matching(truth, queries, "cnt", by=("step",)).withColumnRenamed("answer", "t").join(F.broadcast(floors), "step")
    found = counting.count_matching(released.select(F.col("run").alias("method"), "step", "items", "copies"), queries, "copies", by=("method", "step"))
    methods = F.broadcast(spark.createDataFrame([(m,) for m in METHODS], "method string"))
    every = want.join(methods).join(found, ["method", "step", "qid"], "left")
    error = F.abs(F.coalesce("answer", F.lit(0)) - F.col("t")) / F.greatest(F.col("t"), F.col("floor"))
    return every.groupBy("method", "step").agg(F.avg(error).alias("mean_error"))


# -- runtime ---------------------------------------------------------------------------------------


def seconds(spark: SparkSession, method: str, data: DataFrame, tax: Taxonomy, cfg: ReleaseConfig) -> float:
    """Of a whole series: every allowed update, all releases made. Full refreshes take all sets again at every step."""
    even = tuple(policy("split", cfg.eps, cfg.updates, i) for i in range(cfg.updates + 1))
    start = time.time()
    replay(spark, data, tax, cfg, [Run(method, method, even)], reread=method == "refresh").write.format("noop").mode("overwrite").save()
    return time.time() - start


def records_taken(data: DataFrame, last: int) -> dict[str, int]:
    """Records that each method takes up over a series."""
    row = counting.records_visited(data, last).first()
    return {m: int(row["full_refresh" if m == "refresh" else "one_pass"] or 0) for m in METHODS}


def _points(spark: SparkSession, rows: list[tuple[str, int, int, int, float]], x: str) -> DataFrame:
    """One row a series, without Python in tasks."""
    if not rows:
        return spark.createDataFrame([], f"method string, {x} int, records long, taken long, seconds double")
    points = [F.struct(F.lit(m).alias("method"), F.lit(k).cast("int").alias(x), F.lit(n).cast("long").alias("records"), F.lit(t).cast("long").alias("taken"), F.lit(float(s)).alias("seconds")) for m, k, n, t, s in rows]
    return spark.range(1).select(F.inline(F.array(*points)))


def runtime_by_size(spark: SparkSession, sf_dir: str, view: str, fan_out: int, cfg: ReleaseConfig, ninths: tuple[int, ...] = (5, 6, 7, 8, 9), methods: tuple[str, ...] = METHODS) -> DataFrame:
    """method, ninths, records, taken, seconds: the records of the first ninths of the hash order, all updates."""
    rows = R.records(spark, sf_dir, view).withColumn("step", R.step_by_hash(F.col("rid"), cfg.updates))
    part = F.pmod(F.conv(F.substring(F.md5(F.concat(F.lit("part"), F.col("rid"))), 1, 8), 16, 10).cast("long"), F.lit(9))
    rows = stored(rows.select("items", "step", part.alias("part")))
    tax = R.taxonomy_of(spark, sf_dir, view, fan_out)
    out = []
    for k in ninths:
        data = stored(R.group_sets(rows.where(F.col("part") < k)))
        n = data.agg(F.sum("cnt")).first()[0] or 0
        taken = records_taken(data, cfg.updates)
        out += [(m, k, int(n), taken[m], seconds(spark, m, data, tax, cfg)) for m in methods]
    return _points(spark, out, "ninths")


def folded(rows: DataFrame, k: int) -> DataFrame:
    """Items folded to a universe of k."""
    return rows.withColumn("items", F.array_sort(F.array_distinct(F.transform("items", lambda x: F.pmod(x, F.lit(k)).cast("int")))))


def runtime_by_universe(spark: SparkSession, sf_dir: str, view: str, fan_out: int, cfg: ReleaseConfig, sizes: tuple[int, ...], methods: tuple[str, ...] = METHODS) -> DataFrame:
    """method, items, records, taken, seconds: the same records over universes of several sizes, all updates."""
    rows = stored(R.records(spark, sf_dir, view).select("items", R.step_by_hash(F.col("rid"), cfg.updates).alias("step")))
    out = []
    for k in sizes:
        data = stored(R.group_sets(folded(rows, k)))
        n = data.agg(F.sum("cnt")).first()[0] or 0
        taken = records_taken(data, cfg.updates)
        out += [(m, k, int(n), taken[m], seconds(spark, m, data, Taxonomy(k, fan_out), cfg)) for m in methods]
    return _points(spark, out, "items")


def linearity_of(points: DataFrame, x: str) -> DataFrame:
    """method, slope, r2 of seconds against x."""
    return points.groupBy("method").agg(F.regr_slope("seconds", x).alias("slope"), F.regr_r2("seconds", x).alias("r2"))
