"""Queries on records, steps, universe, taxonomy, cuts, budgets, noise and thresholds."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset import oracles as O
from dpset.catalogue.common import num, query, taxonomy, text
from dpset.functions import budget, cuts, noise
from dpset.functions import sql as sql_functions
from dpset.functions.taxonomy import LEVEL, ancestor, index_shuffled
from dpset.operators import counting
from dpset.plans import partition
from dpset.sources import records as R

for _view in R.VIEWS:
    query(f"records_{_view}", f"WITH {O.records(_view)} SELECT rid, array_to_string(items, ',') AS items FROM rec")(
        lambda s, d, v=_view: R.records(s, d, v).select("rid", text().alias("items"))
    )

query("steps_hash", f"WITH {O.records('basket_type')} SELECT rid, ({O.step_of(50)})::INTEGER AS step FROM rec")(
    lambda s, d: R.records(s, d, "basket_type").select("rid", R.step_by_hash(F.col("rid"), 50).alias("step"))
)
query("steps_by_day", f"WITH {O.records('userday_type')} SELECT rid, greatest(0, day(right(rid, 10)::DATE) - 13)::INTEGER AS step FROM rec")(
    lambda s, d: R.records(s, d, "userday_type").select("rid", R.step_by_day(F.col("rid")).alias("step"))
)
query("steps_by_month", "SELECT o_orderkey, greatest(0, (year(o_orderdate) - 1998) * 12 + month(o_orderdate))::INTEGER AS step FROM orders")(
    lambda s, d: R.table(s, d, "orders").select("o_orderkey", R.step_by_month(F.col("o_orderdate")).alias("step"))
)
query("item_index", f"WITH {O.records('basket_part')} SELECT idx, item FROM idx")(lambda s, d: R.item_index(s, d, "basket_part"))
query("item_index_shuffled", "SELECT (row_number() OVER (ORDER BY md5('dpset|' || item), item) - 1)::INTEGER AS idx, item FROM (SELECT DISTINCT p_brand AS item FROM part)")(
    lambda s, d: index_shuffled(R.universe(s, d, "basket_brand"), "item")
)


@query("bounded_records", f"""WITH {O.records('customer_brand')}, k AS (SELECT rid, x, row_number() OVER (PARTITION BY rid ORDER BY md5(rid || '|' || x), x) AS pos FROM (SELECT rid, unnest(items) AS x FROM rec))
SELECT rid, string_agg(x::VARCHAR, ',' ORDER BY x) AS items FROM k WHERE pos <= 10 GROUP BY rid""")
def _bounded(s: SparkSession, d: str) -> DataFrame:
    """Records of at most ten items, chosen by hash."""
    return R.bound_contributions(R.records(s, d, "customer_brand"), 10).select("rid", text().alias("items"))


def _taxonomy_sql(n: str, f: int) -> str:
    return f"""WITH RECURSIVE n AS (SELECT {n} AS n),
lv AS (SELECT 0 AS level, n AS width, 1::BIGINT AS size FROM n UNION ALL SELECT level + 1, (width + {f} - 1) // {f}, size * {f} FROM lv WHERE width > 1),
nodes AS (SELECT level, ordinal, ordinal * size AS lo, least((ordinal + 1) * size, (SELECT n FROM n)) - 1 AS hi FROM lv, LATERAL (SELECT unnest(range(width)) AS ordinal)),
inner_ AS (SELECT a.level, a.ordinal, count(b.level) AS n_internal FROM nodes a LEFT JOIN nodes b ON b.level >= 1 AND b.level <= a.level AND b.lo >= a.lo AND b.hi <= a.hi GROUP BY 1, 2),
kids AS (SELECT a.level, a.ordinal, count(b.level) AS n_children FROM nodes a LEFT JOIN nodes b ON b.level = a.level - 1 AND b.ordinal // {f} = a.ordinal GROUP BY 1, 2)
SELECT nodes.level, nodes.ordinal, lo, hi, n_children, n_internal FROM nodes JOIN inner_ USING (level, ordinal) JOIN kids USING (level, ordinal)"""


for _f, _v, _c in ((3, "basket_type", "p_type"), (5, "basket_brand", "p_brand"), (10, "basket_name", "p_name")):
    query(f"taxonomy_nodes_f{_f}", _taxonomy_sql(f"(SELECT count(DISTINCT {_c}) FROM part)", _f))(lambda s, d, v=_v, f=_f: R.taxonomy_of(s, d, v, f).nodes(s))
query("taxonomy_ancestors", f"WITH {O.records('basket_part')} SELECT idx, idx // 10 AS a1, idx // 100 AS a2, idx // 1000 AS a3 FROM idx")(
    lambda s, d: R.item_index(s, d, "basket_part").select("idx", *[ancestor(F.col("idx"), k, 10).alias(f"a{k}") for k in (1, 2, 3)])
)
query("taxonomy_internal_counts", f"SELECT level, sum(n_internal)::BIGINT AS total, max(n_internal) AS largest FROM ({_taxonomy_sql('(SELECT count(*) FROM part)', 10)}) GROUP BY level")(
    lambda s, d: R.taxonomy_of(s, d, "basket_part", 10).nodes(s).groupBy("level").agg(F.sum("n_internal").alias("total"), F.max("n_internal").alias("largest"))
)

# -- cuts and budgets ------------------------------------------------------------------------------

_BRAND = f"WITH {O.records('basket_brand')}, up AS (SELECT rid, items, list_sort(list_distinct(list_transform(items, lambda x: x // 5))) AS g FROM rec)"


def brand_cut() -> Column:
    """The records' ancestors at level 1 (fan-out 5) as a cut."""
    return F.transform(F.array_distinct(F.transform("items", lambda x: ancestor(x, 1, 5))), lambda x: x + F.lit(LEVEL))


def name_cut() -> Column:
    """A cut of two levels (fan-out 4): items below 32 at level 1, the others at level 2."""
    at = lambda k, own: F.transform(F.array_distinct(F.transform(F.filter("items", own), lambda x: ancestor(x, k, 4))), lambda x: x + F.lit(k * LEVEL))
    return F.concat(at(1, lambda x: x < 32), at(2, lambda x: x >= 32))


query("cut_internal_total", f"{_BRAND} SELECT rid, len(g)::BIGINT AS n FROM up")(
    lambda s, d: R.records(s, d, "basket_brand").select("rid", cuts.internal_total(brand_cut(), taxonomy(s, d, "basket_brand", 5)).alias("n"))
)


@query("cut_generalizes", f"{_BRAND} SELECT rid, true AS own, true AS root, list_contains(g, 0) AND len(g) = 1 AS first_group FROM up")
def _generalizes(s: SparkSession, d: str) -> DataFrame:
    tax = taxonomy(s, d, "basket_brand", 5)
    tested = {"own": brand_cut(), "root": F.array(F.lit(2 * LEVEL)), "first_group": F.array(F.lit(LEVEL))}
    return R.records(s, d, "basket_brand").select("rid", *[cuts.generalizes(c, F.col("items"), tax).alias(n) for n, c in tested.items()])


@query("cut_children", "SELECT k AS mask, array_to_string(list_transform(list_filter(range(5), lambda i: (k >> i) & 1 = 1), lambda i: '1.' || i), ',') AS key FROM range(1, 32) t(k)")
def _cut_children(s: SparkSession, d: str) -> DataFrame:
    tax = taxonomy(s, d, "basket_brand", 5)
    root = F.array(F.lit(tax.root).cast("long"))
    return s.range(1, 32).select(F.col("id").alias("mask"), cuts.node_key(cuts.mask_cut(root, F.lit(tax.root).cast("long"), F.col("id"), tax)).alias("key"))


@query("cut_split_choice", f"""WITH {O.records('basket_name')}, up AS (SELECT rid, list_transform(list_distinct(list_transform(list_filter(items, lambda x: x < 32), lambda x: x // 4)), lambda x: x + {LEVEL}) AS lo,
    list_transform(list_distinct(list_transform(list_filter(items, lambda x: x >= 32), lambda x: x // 16)), lambda x: x + {2 * LEVEL}) AS hi FROM rec)
SELECT rid, coalesce(list_min(hi), list_min(lo)) AS coarse, coalesce(list_min(lo), list_min(hi)) AS leftmost,
    list_sort(list_transform(list_concat(lo, hi), lambda x: md5('dpset|' || x) || '|' || x))[1].split_part('|', 2)::BIGINT AS seeded FROM up""")
def _cut_split_choice(s: SparkSession, d: str) -> DataFrame:
    """Which node of a cut of two levels each order expands next."""
    tax = taxonomy(s, d, "basket_name", 4)
    rows = R.records(s, d, "basket_name").select("rid", name_cut().alias("cut"))
    return rows.select("rid", *[cuts.next_split(F.col("cut"), tax, o).alias(n) for n, o in (("coarse", "coarse_first"), ("leftmost", "left_first"), ("seeded", "seeded"))])


# A two-level path: the cut of all groups, then one more group opened at each step.
_PATHS = _BRAND + f""", pp AS (SELECT rid, items, g, j, md5(array_to_string(list_concat(list_filter(items, lambda x: list_position(g, x // 5) <= j)::BIGINT[],
    list_transform(g[j + 1:], lambda x: x + {LEVEL})::BIGINT[]), ',')) AS id, len(g) - j AS n FROM (SELECT rid, items, g, unnest(range(0, len(g) + 1)) AS j FROM up))"""
# rest before step j is 5/12 * (1 - j/k) for k groups; each test below the root's costs 5/12/k.
_EPS = "CASE WHEN j = 0 THEN 0.5 / 6 WHEN n = 0 THEN 0.5 + 5.0 / 12 / len(g) ELSE 5.0 / 12 / len(g) END"


def brand_paths(s: SparkSession, d: str) -> DataFrame:
    rows = R.records(s, d, "basket_brand").select("rid", "items")
    return rows.select("rid", F.posexplode(cuts.path(F.col("items"), taxonomy(s, d, "basket_brand", 5))).alias("at", "p")).select("rid", "at", "p.*")


query("record_paths_brand", f"{_PATHS} SELECT rid, j::INTEGER AS at, id, n::BIGINT AS n_internal, n = 0 AS leaf FROM pp")(lambda s, d: brand_paths(s, d).select("rid", "at", "id", "n_internal", "leaf"))
query("path_alphas_brand", f"{_PATHS} SELECT rid, j::INTEGER AS at, round({_EPS}, 9) AS eps FROM pp")(lambda s, d: brand_paths(s, d).select("rid", "at", num("eps", 9).alias("eps")))
query("path_budget_sums", f"{_PATHS} SELECT rid, round(sum({_EPS}), 9) AS total FROM pp GROUP BY rid")(lambda s, d: brand_paths(s, d).groupBy("rid").agg(num(F.sum("eps"), 9).alias("total")))
_ARRIVED = f"(SELECT step, count(*) AS records FROM (SELECT ({O.step_of(5)})::INTEGER AS step FROM (SELECT o_orderkey::VARCHAR AS rid FROM orders)) GROUP BY step)"


def _ledger_of(s: SparkSession, d: str, budgets: list[float]) -> DataFrame:
    """step, records, eps, total so far, of the steps in which orders arrive."""
    steps = R.table(s, d, "orders").select(R.step_by_hash(F.col("o_orderkey").cast("string"), len(budgets) - 1).alias("step")).groupBy("step").agg(F.count(F.lit(1)).alias("records"))
    return steps.join(F.broadcast(counting.ledger(budgets, s)), "step").select("step", "records", num("eps", 9).alias("eps"), num("total", 9).alias("total"))


query("budget_per_step", f"SELECT step, records, round(10.0::DOUBLE / 6, 9) AS eps, round((step + 1) * 10.0::DOUBLE / 6, 9) AS total FROM {_ARRIVED}")(lambda s, d: _ledger_of(s, d, budget.allocate(10, 5)))
query("budget_front_loaded", f"SELECT step, records, round(CASE step WHEN 0 THEN 5.0 ELSE 1.0 END, 9)::DOUBLE AS eps, round(5.0 + step, 9)::DOUBLE AS total FROM {_ARRIVED}")(lambda s, d: _ledger_of(s, d, budget.allocate(10, 5, "front_loaded")))
query("budget_composition", "SELECT o_custkey, sum((1 + o_orderkey % 4) * 0.25::DOUBLE) AS sequential, max((1 + o_orderkey % 4) * 0.25::DOUBLE) AS parallel FROM orders GROUP BY o_custkey")(
    # A release over each order: what they cost if they are all about its customer, and if each is about somebody else.
    lambda s, d: R.table(s, d, "orders").select("o_custkey", ((1 + F.col("o_orderkey") % 4) * 0.25).alias("eps")).groupBy("o_custkey").agg(*[budget.composed(F.col("eps"), k).alias(k) for k in ("sequential", "parallel")])
)


@query("update_bound_refusal", "SELECT i::INTEGER AS step, i <= 2 AS admitted FROM range(4) t(i)")
def _update_bound_refusal(s: SparkSession, d: str) -> DataFrame:
    bound, out = budget.UpdateBound(2), []
    for i in range(4):
        try:
            bound.admit(i)
            out.append((i, True))
        except budget.UpdateRefused:
            out.append((i, False))
    return s.createDataFrame(out, "step int, admitted boolean")


# -- noise, thresholds, classes --------------------------------------------------------------------


def _draw_sql(letter: str) -> str:
    return f"'{letter}|' || i"


query("laplace_keyed", f"SELECT i AS id, round({O.laplace(_draw_sql('k'), '2.0')}, 6) AS x FROM range(2000) t(i)")(lambda s, d: s.range(2000).select("id", num(noise.laplace(noise.uniform("k", F.col("id")), 2.0)).alias("x")))


@query("laplace_moments", f"WITH x AS (SELECT {O.laplace(_draw_sql('m'), '1.0')} AS x FROM range(20000) t(i)) SELECT round(avg(x), 6) AS mean, round(var_pop(x), 6) AS variance, round(avg((x >= 2)::INTEGER), 6) AS tail FROM x")
def _moments(s: SparkSession, d: str) -> DataFrame:
    x = s.range(20000).select(noise.laplace(noise.uniform("m", F.col("id")), 1.0).alias("x"))
    return x.agg(num(F.avg("x")).alias("mean"), num(F.var_pop("x")).alias("variance"), num(F.avg((F.col("x") >= 2).cast("int"))).alias("tail"))


_Q = repr(math.exp(-0.5))
query("geometric_keyed", f"""WITH u AS (SELECT i, {O.uniform(_draw_sql('g'))} AS u FROM (SELECT o_orderkey AS i FROM orders))
SELECT i AS id, CASE WHEN u < {_Q} / (1 + {_Q}) THEN least(-floor(ln(u * (1 + {_Q})) / ln({_Q})), -1) WHEN u <= 1 / (1 + {_Q}) THEN 0
    ELSE greatest(ceil(ln((1 - u) * (1 + {_Q})) / ln({_Q})) - 1, 1) END::DOUBLE AS x FROM u""")(lambda s, d: R.table(s, d, "orders").select(F.col("o_orderkey").alias("id")).select("id", noise.geometric(noise.uniform("g", F.col("id")), 2.0).alias("x")))


def _thetas(s: SparkSession, scheme: str) -> DataFrame:
    rows = s.range(1, 101).select("id", (1 + F.col("id") % 7).alias("visits"), (0.01 * F.col("id")).alias("alpha"))
    rows = rows.withColumn("sum_inv_alpha", F.col("visits") / F.col("alpha") + F.col("id"))
    return rows.select("id", num(budget.theta(2.0, F.col("sum_inv_alpha"), F.col("visits"), F.col("alpha"), scheme)).alias("theta"))


query("theta_mean", "SELECT i AS id, round(sqrt(2.0) * 2 * ((1 + i % 7) / (0.01::DOUBLE * i) + i) / (1 + i % 7), 6) AS theta FROM range(1, 101) t(i)")(lambda s, d: _thetas(s, "mean"))
query("theta_current", "SELECT i AS id, round(sqrt(2.0) * 2 / (0.01::DOUBLE * i), 6) AS theta FROM range(1, 101) t(i)")(lambda s, d: _thetas(s, "current"))
query("critical_c", "SELECT f::INTEGER AS f, nodes, round(ln((2 ** f - 1) / 2) / sqrt(2.0), 6) AS c, round((2 ** f - 1) * exp(-sqrt(2.0) * 2) / 2, 6) AS phantoms FROM (SELECT 2 + o_orderkey % 9 AS f, count(*) AS nodes FROM orders GROUP BY 1)")(
    # Orders stand for nodes of several fan-outs.
    lambda s, d: R.table(s, d, "orders").groupBy((2 + F.col("o_orderkey") % 9).cast("int").alias("f")).agg(F.count(F.lit(1)).alias("nodes")).join(
        F.broadcast(s.createDataFrame([(f, round(budget.critical_c(f), 6), round(partition.expected_phantoms(f, 2.0), 6)) for f in range(2, 11)], "f int, c double, phantoms double")), "f"
    )
)
query("node_status", "SELECT i AS id, CASE WHEN i - 50 >= 20 THEN 'established' WHEN i - 50 > 0 THEN 'pending' ELSE 'pruned' END AS status FROM range(100) t(i)")(
    lambda s, d: s.range(100).select("id", budget.classify(F.col("id") - 50.0, F.lit(20.0), F.lit(False)).alias("status"))
)

# -- SQL functions ---------------------------------------------------------------------------------


@query("sql_dp_laplace", f"SELECT i AS id, round({O.laplace(_draw_sql('q'), '3.0')}, 6) AS x FROM range(500) t(i)")
def _sql_laplace(s: SparkSession, d: str) -> DataFrame:
    sql_functions.register(s, taxonomy(s, d, "basket_brand", 5))
    return s.sql("SELECT id, round(dp_laplace('q|' || id, 3.0D), 6) AS x FROM range(500)")


@query("sql_contains_all", f"WITH {O.records('basket_type')} SELECT rid, list_contains(items, 0) AND list_contains(items, 2) AS has FROM rec")
def _sql_contains(s: SparkSession, d: str) -> DataFrame:
    sql_functions.register(s, taxonomy(s, d, "basket_brand", 5))
    return s.sql("SELECT rid, contains_all(items, array(0, 2)) AS has FROM {rec}", rec=R.records(s, d, "basket_type"))


@query("sql_cut_internal", f"{_BRAND} SELECT rid, len(g)::BIGINT AS n FROM up")
def _sql_internal(s: SparkSession, d: str) -> DataFrame:
    sql_functions.register(s, taxonomy(s, d, "basket_brand", 5))
    return s.sql("SELECT rid, cut_internal(cut) AS n FROM {cuts}", cuts=R.records(s, d, "basket_brand").select("rid", brand_cut().alias("cut")))
