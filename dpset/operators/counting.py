"""Counting queries over releases and records, workloads of random itemsets, and the measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.functions.noise import laplace, uniform
from dpset.functions.taxonomy import Taxonomy

#: A workload is broadcast up to this many queries; beyond it the inverted index joins by shuffle.
MOST_BROADCAST_QUERIES = 10_000


def random_workload(spark: SparkSession, tax: Taxonomy, n: int, longest: int, seed: str = "workload") -> DataFrame:
    """qid, items: n itemsets of 1 to longest items drawn from the universe by keyed hashes."""
    draw = lambda i: F.floor(uniform(seed, F.col("qid"), i) * tax.n).cast("int")
    items = F.array_sort(F.array_distinct(F.transform(F.sequence(F.lit(1), F.col("qid") % longest + 1), draw)))
    return spark.range(n).select(F.col("id").cast("int").alias("qid")).select("qid", items.alias("items"))


def mask(items: Column) -> Column:
    """Items as bits of a long (universes of at most 62 items)."""
    return F.aggregate(items, F.lit(0).cast("long"), lambda acc, x: acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), x)))


def count_matching(rows: DataFrame, q: DataFrame, value: str, kind: str = "superset", by: tuple[str, ...] = ()) -> DataFrame:
    """qid (and by) with the sum of value over itemsets that hold all, any or exactly the items of the query; 0 where none does.

    rows: items, value, by. A workload of up to MOST_BROADCAST_QUERIES is broadcast and compared with every itemset; a larger one meets
    them over its items, by equality joins.
    """
    if kind == "superset" and q.count() <= MOST_BROADCAST_QUERIES:
        found = _supersets(rows.select("items", *by, value), q).groupBy("qid", *by).agg(F.sum(value).alias("answer"))
    elif q.count() <= MOST_BROADCAST_QUERIES:
        test = {"any": F.arrays_overlap("q_items", "items"), "equal": F.col("q_items") == F.col("items")}[kind]
        found = rows.join(F.broadcast(q.select("qid", F.col("items").alias("q_items"))), test).groupBy("qid", *by).agg(F.sum(value).alias("answer"))
    else:
        found = _over_items(rows, q, value, kind, by)
    base = q.select("qid")
    for c in by:
        base = base.join(F.broadcast(rows.select(c).distinct()))  # steps or runs: settings, not data
    return base.join(found, ["qid", *by], "left").select("qid", *by, F.coalesce("answer", F.lit(0)).alias("answer"))


def _supersets(rows: DataFrame, q: DataFrame) -> DataFrame:
    """Rows with the qid of each query whose items they all hold: a row meets the queries that begin with one of its items (or have none, -1)."""
    asked = q.select("qid", F.col("items").alias("q_items"), F.coalesce(F.get("items", F.lit(0)), F.lit(-1)).cast("int").alias("anchor"))
    begun = F.explode(F.array_distinct(F.concat(F.array(F.lit(-1)), F.col("items").cast("array<int>")))).alias("anchor")
    return rows.select("*", begun).join(F.broadcast(asked), "anchor").where(F.size(F.array_except("q_items", "items")) == 0)


def count_matching_runs(rows: DataFrame, q: DataFrame, value: str, run: str) -> DataFrame:
    """count_matching of supersets by run, of rows whose itemsets many runs share: qid, run, answer where a run has one."""
    if q.count() > MOST_BROADCAST_QUERIES:
        return count_matching(rows.select(run, "items", value), q, value, by=(run,))
    by_set = rows.groupBy("items").agg(F.collect_list(F.struct(run, value)).alias("by_run"))  # as many entries as runs
    return _supersets(by_set, q).select("qid", F.explode("by_run").alias("r")).select("qid", F.col("r")[run].alias(run), F.col("r")[value].alias(value)).groupBy("qid", run).agg(F.sum(value).alias("answer"))


def _over_items(rows: DataFrame, q: DataFrame, value: str, kind: str, by: tuple[str, ...]) -> DataFrame:
    leaves = rows.groupBy("items", *by).agg(F.sum(value).alias("v"))
    if kind == "equal":
        return leaves.join(q.select("qid", "items"), "items").groupBy("qid", *by).agg(F.sum("v").alias("answer"))
    wanted = q.select("qid", F.size("items").alias("n"), F.explode("items").alias("item"))
    hits = leaves.select("items", *by, "v", F.explode("items").alias("item")).join(wanted, "item").groupBy("qid", "n", "items", *by).agg(F.count(F.lit(1)).alias("k"), F.max("v").alias("v"))
    return (hits if kind == "any" else hits.where("k = n")).groupBy("qid", *by).agg(F.sum("v").alias("answer"))


def count_bitmask(rows: DataFrame, q: DataFrame, value: str) -> DataFrame:
    """Supersets for universes of at most 62 items: one compare of longs, inside generated code."""
    if q.count() > MOST_BROADCAST_QUERIES:
        return count_matching(rows, q, value)
    m = q.select("qid", mask(F.col("items")).alias("m"))
    found = rows.select(mask(F.col("items")).alias("r"), value).join(F.broadcast(m), F.col("r").bitwiseAND(F.col("m")) == F.col("m")).groupBy("qid").agg(F.sum(value).alias("answer"))
    return q.select("qid").join(found, "qid", "left").select("qid", F.coalesce("answer", F.lit(0)).alias("answer"))


def count_inverted(rows: DataFrame, q: DataFrame, value: str) -> DataFrame:
    """Supersets by an inverted index: equality joins on items, for large universes and workloads."""
    found = _over_items(rows, q, value, "superset", ())
    return q.select("qid").join(found, "qid", "left").select("qid", F.coalesce("answer", F.lit(0)).alias("answer"))


def item_support(rows: DataFrame, value: str) -> DataFrame:
    return rows.select(F.explode("items").alias("item"), value).groupBy("item").agg(F.sum(value).alias("support"))


def pair_support(rows: DataFrame, value: str) -> DataFrame:
    """Pairs of items of one set, made inside the row: no join."""
    pairs = F.flatten(F.transform("items", lambda a, i: F.transform(F.slice(F.col("items"), i + 2, F.size("items")), lambda b: F.struct(a.alias("a"), b.alias("b")))))
    return rows.select(F.explode(pairs).alias("p"), value).groupBy(F.col("p.a").alias("a"), F.col("p.b").alias("b")).agg(F.sum(value).alias("support"))


def top_itemsets(rows: DataFrame, value: str, k: int) -> DataFrame:
    return rows.select("items", value).orderBy(F.desc(value), F.array_join("items", ",")).limit(k)


# -- measures --------------------------------------------------------------------------------------


def relative_error(truth: DataFrame, noisy: DataFrame, floor: float, by: tuple[str, ...] = ("qid",)) -> DataFrame:
    """|noisy - true| / max(true, floor) for each query; answers that are missing on one side are 0."""
    t, n = truth.select(*by, F.col("answer").alias("t")), noisy.select(*by, F.col("answer").alias("v"))
    t0, v0 = F.coalesce("t", F.lit(0)), F.coalesce("v", F.lit(0))
    return t.join(n, list(by), "full").select(*by, t0.cast("double").alias("truth"), v0.cast("double").alias("noisy"), (F.abs(v0 - t0) / F.greatest(t0, F.lit(floor))).alias("error"))


def fidelity(truth: DataFrame, release: DataFrame) -> DataFrame:
    """Of two histograms (items, cnt) and (items, copies): totals, L1 distance, precision and recall of the published sets."""
    both = truth.select("items", "cnt").join(release.select("items", "copies"), "items", "full").select(F.coalesce("cnt", F.lit(0)).alias("t"), F.coalesce("copies", F.lit(0)).alias("c"))
    hit = F.count_if((F.col("t") > 0) & (F.col("c") > 0))
    return both.agg(F.sum("t").alias("records"), F.sum("c").alias("copies"), F.sum(F.abs(F.col("t") - F.col("c"))).alias("l1"), (hit / F.greatest(F.count_if(F.col("c") > 0), F.lit(1))).alias("precision"), (hit / F.greatest(F.count_if(F.col("t") > 0), F.lit(1))).alias("recall"))


def predicted_std(counts: DataFrame, key: str = "node_key") -> DataFrame:
    """Standard deviation of the sum of all counts of a node, from the budgets that they were drawn with."""
    return counts.groupBy(key).agg(F.sqrt(F.sum(2 / (F.col("alpha") * F.col("alpha")))).alias("std"))


def empirical_std(secrets: DataFrame, budgets: list[float]) -> DataFrame:
    """empirical, predicted, agrees: the spread over secrets (id) of a sum of one count a step, without any record."""
    total = F.lit(0.0)
    for i, eps in enumerate(budgets):
        total = total + laplace(uniform(F.concat(F.lit("std"), F.col("id").cast("string")), F.lit(str(i)), F.lit("x")), 1 / eps)
    predicted = sum(2 / eps**2 for eps in budgets) ** 0.5
    out = secrets.select(total.alias("x")).agg(F.stddev_pop("x").alias("x"))
    return out.select(F.round("x", 4).alias("empirical"), F.lit(round(predicted, 4)).alias("predicted"), (F.abs(F.col("x") / predicted - 1) < 0.05).alias("agrees"))


def linearity(points: DataFrame, x: str, y: str) -> DataFrame:
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))


def records_visited(batches: DataFrame, last: int) -> DataFrame:
    """Records read over a series: each batch once, or everything again at each step."""
    n = batches.where(F.col("step") <= last).groupBy("step").agg(F.sum("cnt").alias("n"))
    return n.agg(F.sum("n").alias("one_pass"), F.sum(F.col("n") * (last + 1 - F.col("step"))).alias("full_refresh"))


def ledger(budgets: list[float], spark: SparkSession) -> DataFrame:
    """step, eps, total so far."""
    total, rows = 0.0, []
    for i, e in enumerate(budgets):
        total += e
        rows.append((i, float(e), float(total)))
    return spark.createDataFrame(rows, "step int, eps double, total double")
