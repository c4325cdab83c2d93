"""Queries on static and incremental releases, phantoms, sums over steps, baselines, budgets that were spent."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset import oracles as O
from dpset.catalogue.common import EXACT, PRINTED, PRIVATE, SCARCE, UPDATES, all_sets, batches, digest, num, query, run, taxonomy, text, types
from dpset.functions import budget, cuts
from dpset.functions import sql as sql_functions
from dpset.functions.taxonomy import LEVEL
from dpset.operators import audit, baselines, counting, psum, series
from dpset.operators.storage import shared_dir, stored
from dpset.plans import partition, replay
from dpset.sources import records as R

# -- static ----------------------------------------------------------------------------------------

for _view, _f in (("basket_type", 3), ("basket_brand", 5), ("basket_name", 4), ("userday_bucket", 10), ("basket_part", 10)):
    query(f"static_exact_{_view.split('_')[1]}", f"WITH {O.all_sets(_view)} SELECT s AS items, cnt AS copies FROM t")(
        lambda s, d, v=_view, f=_f: series.static_release(s, all_sets(s, d, v), taxonomy(s, d, v, f), EXACT).select(text().alias("items"), "copies")
    )

_PRUNE = 80
_PRUNED = f"""WITH {O.all_sets('basket_brand')}, g AS (SELECT items, cnt, list_sort(list_distinct(list_transform(items, lambda x: x // 5))) AS g FROM t),
path AS (SELECT items, cnt, j, len(g) = j AS leaf, md5(array_to_string(list_concat(list_filter(items, lambda x: list_position(g, x // 5) <= j)::BIGINT[],
    list_transform(g[j + 1:], lambda x: x + {LEVEL})::BIGINT[]), ',')) AS key FROM (SELECT *, unnest(range(0, len(g) + 1)) AS j FROM g)),
n AS (SELECT key, sum(cnt)::BIGINT AS cnt, min(j) + 1 AS depth FROM path GROUP BY key),
stop AS (SELECT items, coalesce(min(j) FILTER (NOT leaf AND n.cnt < {_PRUNE}), 1000) AS stop FROM path JOIN n USING (key) GROUP BY items)
SELECT DISTINCT n.key AS node_key, n.depth::INTEGER AS depth, n.cnt FROM n JOIN path USING (key) JOIN stop USING (items) WHERE path.j <= stop"""
for _name, _strategy in (("brand", partition.one_shot), ("rounds", partition.rounds), ("chosen", partition.prune)):
    query(f"static_pruned_{_name}", _PRUNED)(lambda s, d, p=_strategy: p(all_sets(s, d, "basket_brand"), taxonomy(s, d, "basket_brand", 5), _PRUNE))

_REL = " SELECT step, s AS items, round(noisy, 6) AS noisy, copies FROM rel"
for _name, _view, _n, _f in (("private_userday", "userday_type", 5, 5), ("private_type", "basket_type", 6, 3)):
    query(f"static_{_name}", f"WITH {O.tree_series(_view, _n, _f, [10.0])}{_REL}")(
        lambda s, d, v=_view, f=_f: digest(series.static_release(s, all_sets(s, d, v), taxonomy(s, d, v, f), PRIVATE))
    )
query("baseline_flat", f"WITH {O.tree_series('basket_type', 6, 6, [10.0])}{_REL}")(lambda s, d: digest(baselines.flat_histogram(s, all_sets(s, d, "basket_type"), 6, PRIVATE)))

# -- series ----------------------------------------------------------------------------------------


def cumulative(view: str, step: str | None = None) -> str:
    """True counts after each step."""
    return f"WITH {O.sets(view, UPDATES, step)} SELECT k::INTEGER AS step, s AS items, sum(cnt)::BIGINT AS copies FROM b, range({UPDATES + 1}) t(k) WHERE b.step <= k GROUP BY 1, 2"


def plain(rows: DataFrame, n: str = "copies") -> DataFrame:
    return rows.select("step", text().alias("items"), n)


for _view, _f in (("basket_type", 3), ("basket_brand", 5)):
    query(f"update_exact_{_view.split('_')[1]}", cumulative(_view))(lambda s, d, v=_view, f=_f: plain(run(s, d, v, f, EXACT).all_releases()))

_MONTH = "greatest(0, (year(o_orderdate) - 1998) * 12 + month(o_orderdate))"
_GROWING = f"""WITH m AS (SELECT o_orderkey, o_custkey, {_MONTH} AS month FROM orders),
st AS (SELECT o_orderkey, o_custkey, CASE WHEN month = 0 THEN 0 ELSE least((month - 1) * {UPDATES} // 44 + 1, {UPDATES}) END AS step FROM m),
idx AS (SELECT item, (row_number() OVER (ORDER BY item) - 1)::INTEGER AS idx FROM (SELECT DISTINCT p_brand AS item FROM part)),
rec AS (SELECT o_custkey, step, list_sort(list(DISTINCT idx)) AS items FROM st JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN idx ON item = p_brand GROUP BY 1, 2),
b AS (SELECT step, array_to_string(items, ',') AS s, count(*) AS cnt FROM rec GROUP BY 1, 2)
SELECT k::INTEGER AS step, s AS items, sum(cnt)::BIGINT AS copies FROM b, range({UPDATES + 1}) t(k) WHERE b.step <= k GROUP BY 1, 2"""


@query("update_growing_customers", _GROWING)
def _growing(s: SparkSession, d: str) -> DataFrame:
    """Individuals that grow: what a customer buys in a later step is a record of that step."""
    data = stored(R.growing_customers(s, d, UPDATES))
    return plain(series.run(s, data, taxonomy(s, d, "customer_brand", 5), EXACT).all_releases())


_EVEN = [0.2 / (UPDATES + 1)] * (UPDATES + 1)
_FRONT = budget.allocate(0.2, UPDATES, "front_loaded")
_AS_PRINTED = {"mode": "printed", "visit": "touched", "retain": True}
#: Variants of a series over item types (a taxonomy of two levels): settings, budgets, and the same in SQL.
VARIANTS = {
    "update_strict": (SCARCE, _EVEN, {}),
    "update_printed": (PRINTED, _EVEN, _AS_PRINTED),
    "update_carry_on": (PRINTED.but(visit="known"), _EVEN, _AS_PRINTED | {"visit": "known"}),
    "update_carry_off": (SCARCE.but(carry_held=False), _EVEN, {"carry": False}),
    "update_printed_carry_off": (PRINTED.but(carry_held=False), _EVEN, _AS_PRINTED | {"carry": False}),
    "update_retain_off": (PRINTED.but(retain_semi=False), _EVEN, _AS_PRINTED | {"retain": False}),
    "update_reuse_alpha": (SCARCE.but(reuse_alpha=True), _EVEN, {"reuse": True}),
    "update_front_loaded": (SCARCE.but(allocation="front_loaded"), _FRONT, {}),
    "update_theta_current": (SCARCE.but(scheme="current", allocation="front_loaded"), _FRONT, {"scheme": "current"}),
    "update_private_touched": (SCARCE.but(visit="touched"), _EVEN, {"visit": "touched"}),
}


def tree(name: str) -> str:
    _, budgets, more = VARIANTS[name]
    return "WITH " + O.tree_series("basket_type", 6, 3, budgets, **more)


for _name, (_cfg, _, _) in VARIANTS.items():
    query(_name, tree(_name) + _REL)(lambda s, d, c=_cfg: digest(types(s, d, c).all_releases()))
for _name, _kind in (("known", "known"), ("touched", "touched")):
    query(f"update_private_userday_{_name}", "WITH " + O.tree_series("userday_type", 5, 5, [10 / 6] * 6, visit=_kind) + _REL)(lambda s, d, v=_kind: digest(run(s, d, "userday_type", 5, PRIVATE.but(visit=v)).all_releases()))

_STRICT = tree("update_strict")
_LEAVES = "(SELECT DISTINCT id, s FROM px WHERE leaf)"


@query("update_order_left", "WITH " + O.tree_series("basket_type", 6, 3, [10 / 6] * 6) + " SELECT step, s AS items, round(noisy, 6) AS noisy, copies FROM rel")
def _left(s: SparkSession, d: str) -> DataFrame:
    """On two levels, left first and coarse first split the same node next, so the releases are equal."""
    return digest(types(s, d, PRIVATE.but(order="left_first")).all_releases())


@query("update_restart", _STRICT + _REL)
def _restart(s: SparkSession, d: str) -> DataFrame:
    """A series that loses its driver after step 2, is taken up from its folder, and gets step 2 again."""
    folder, data, tax = shared_dir(s), batches(s, d, "basket_type"), taxonomy(s, d, "basket_type", 3)
    batch = lambda i: data.where(F.col("step") == i).select("items", "cnt")
    first = series.Series(s, tax, SCARCE, folder)
    for i in range(3):
        first.apply(i, batch(i))
    again = series.Series(s, tax, SCARCE, folder)
    for i in range(2, UPDATES + 1):
        again.apply(i, batch(i))
    return digest(again.all_releases())


@query("update_replayed", _STRICT + _REL)
def _replayed(s: SparkSession, d: str) -> DataFrame:
    """The same series with all its steps at once."""
    own = replay.Run("own", "incremental", tuple(_EVEN))
    return digest(replay.replay(s, batches(s, d, "basket_type"), taxonomy(s, d, "basket_type", 3), SCARCE, [own]))


@query("update_initial_flat")
def _initial(s: SparkSession, d: str) -> DataFrame:
    """A series whose first release comes from another sanitizer: a flat histogram."""

    def flat(spark, sets, tax, cfg, eps):
        return baselines.flat_histogram(spark, sets, tax.n, cfg.but(eps=eps)).select("items", "noisy")

    made = series.Series(s, taxonomy(s, d, "basket_type", 3), PRIVATE, initial=flat)
    for i in range(UPDATES + 1):
        made.apply(i, batches(s, d, "basket_type").where(F.col("step") == i).select("items", "cnt"))
    return digest(made.all_releases())


query("release_accumulated", f"{_STRICT} SELECT s AS items, round(noisy, 6) AS noisy, copies FROM rel WHERE step = {UPDATES}")(lambda s, d: digest(types(s, d, SCARCE).releases[UPDATES]).drop("step"))
query("release_copies", f"{_STRICT} SELECT s AS items, unnest(range(1, copies + 1)) AS copy FROM rel WHERE step = {UPDATES}")(lambda s, d: series.expand_copies(types(s, d, SCARCE).releases[UPDATES]).select(text().alias("items"), "copy"))
query("release_update_only", f"{_STRICT} SELECT {UPDATES} AS step, s AS items, round(nc, 6) AS noisy, round(nc)::BIGINT AS copies FROM x{UPDATES} JOIN {_LEAVES} l USING (id) WHERE counted AND nc >= theta AND round(nc) >= 1")(
    lambda s, d: digest(series.publish(types(s, d, SCARCE).nodes, UPDATES, SCARCE.but(basis="update")))
)

_CUSTOMERS = "WITH " + O.tree_series("customer_type", 6, 3, [10 / 6] * 6)
query("phantoms_enumerated", f"{_CUSTOMERS} SELECT id AS node_key, began::INTEGER AS first_step, round(psum, 6) AS psum FROM x{UPDATES} WHERE phantom")(
    lambda s, d: run(s, d, "customer_type", 3, PRIVATE).nodes.where("phantom").select("node_key", "first_step", num("psum").alias("psum"))
)
query("phantoms_published", f"{_CUSTOMERS}{_REL}")(lambda s, d: digest(run(s, d, "customer_type", 3, PRIVATE).all_releases()))
query("phantoms_flat", "WITH " + O.tree_series("user_type", 5, 5, [10 / 6] * 6) + _REL)(lambda s, d: digest(run(s, d, "user_type", 5, PRIVATE).all_releases()))
query("phantoms_binomial")(lambda s, d: digest(run(s, d, "customer_type", 3, PRIVATE.but(phantoms="binomial")).all_releases()))

# -- sums over steps -------------------------------------------------------------------------------

_COUNTS = " n AS (" + " UNION ALL ".join(f"SELECT {i} AS step, s AS items, nc, alpha FROM x{i} JOIN {_LEAVES} l USING (id) WHERE counted" for i in range(UPDATES + 1)) + ")"


def type_counts(s: SparkSession, d: str) -> DataFrame:
    return psum.by_items(types(s, d, SCARCE).all_counts())


query("psum_prefix", f"{_STRICT},{_COUNTS} SELECT step, items, round(sum(nc) OVER (PARTITION BY items ORDER BY step), 6) AS psum FROM n")(
    lambda s, d: psum.prefix(type_counts(s, d), "items").select("step", text().alias("items"), num("psum").alias("psum"))
)
_RANGE = f"{_STRICT},{_COUNTS} SELECT items, round(coalesce(sum(nc) FILTER (step BETWEEN 2 AND 4), 0), 6) AS psum FROM n WHERE step <= 4 GROUP BY items"
query("psum_range", _RANGE)(lambda s, d: psum.between(type_counts(s, d), 2, 4, "items").select(text().alias("items"), num("psum").alias("psum")))


@query("sql_psum_range", _RANGE)
def _sql_range(s: SparkSession, d: str) -> DataFrame:
    sql_functions.views(types(s, d, SCARCE))
    return sql_functions.psum_range(s, 2, 4).select(text().alias("items"), num("psum").alias("psum"))


@query("sql_release_step", f"{_STRICT} SELECT step, s AS items, round(noisy, 6) AS noisy, copies FROM rel WHERE step = 3")
def _sql_step(s: SparkSession, d: str) -> DataFrame:
    sql_functions.views(types(s, d, SCARCE))
    return digest(sql_functions.release_step(s, 3))


@query("psum_by_cut", f"WITH {O.sets('basket_type', UPDATES)} SELECT k::INTEGER AS step, sum(cnt)::DOUBLE AS noisy, sum(cnt)::BIGINT AS copies FROM b, range({UPDATES + 1}) t(k) WHERE b.step <= k AND len(list_filter(items, lambda x: x >= 3)) = 0 GROUP BY 1")
def _by_cut(s: SparkSession, d: str) -> DataFrame:
    return psum.by_cut(types(s, d, EXACT).all_releases(), F.array(F.lit(LEVEL)), taxonomy(s, d, "basket_type", 3))


query("predicted_std", f"{_STRICT},{_COUNTS} SELECT items, round(sqrt(sum(2 / (alpha * alpha))), 6) AS std FROM n GROUP BY items")(
    lambda s, d: counting.predicted_std(type_counts(s, d), "items").select(text().alias("items"), num("std").alias("std"))
)
_DRAWS = " + ".join(O.laplace(f"'std' || k || '|{i}|x'", f"{6 / 0.2!r}") for i in range(UPDATES + 1))


@query("empirical_std", f"WITH x AS (SELECT {_DRAWS} AS x FROM (SELECT o_orderkey AS k FROM orders)) SELECT round(stddev_pop(x), 4) AS empirical, {round(math.sqrt(2 * 6) * 6 / 0.2, 4)!r} AS predicted, abs(stddev_pop(x) / {math.sqrt(2 * 6) * 6 / 0.2!r} - 1) < 0.05 AS agrees FROM x")
def _empirical(s: SparkSession, d: str) -> DataFrame:
    """The spread of a sum over all steps of an even budget, over a secret for each order, beside the prediction."""
    return counting.empirical_std(R.table(s, d, "orders").select(F.col("o_orderkey").alias("id")), _EVEN)


# -- baselines -------------------------------------------------------------------------------------


def of_each(how: Callable, cfg, rule: str = "split") -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: how(s, batches(s, d, "basket_type"), taxonomy(s, d, "basket_type", 3), cfg, rule)


_SHARES = {r: [budget.policy(r, 10.0, UPDATES, i) for i in range(UPDATES + 1)] for r in ("full", "split", "halving", "telescoping")}


def separate_sql(rule: str) -> str:
    return f"WITH {O.tree_series('basket_type', 6, 3, _SHARES[rule], each='batch')} SELECT k::INTEGER AS step, s AS items, round(sum(noisy), 6) AS noisy, sum(copies)::BIGINT AS copies FROM rel, range({UPDATES + 1}) t(k) WHERE step <= k GROUP BY 1, 2"


def refresh_sql(rule: str) -> str:
    return f"WITH {O.tree_series('basket_type', 6, 3, _SHARES[rule], each='all')}{_REL}"


for _name, _how, _sql in (("separate", baselines.separate_batches, separate_sql), ("refresh", baselines.full_refresh, refresh_sql)):
    query(f"baseline_{_name}_exact", cumulative("basket_type"))(lambda s, d, h=_how: plain(of_each(h, EXACT)(s, d)))
    query(f"baseline_{_name}_private", _sql("split"))(lambda s, d, h=_how: digest(of_each(h, PRIVATE)(s, d)))
    for _rule in ("full", "halving", "telescoping"):
        query(f"baseline_{_name}_{_rule}", _sql(_rule))(lambda s, d, h=_how, r=_rule: digest(of_each(h, PRIVATE, r)(s, d)))


@query("budget_policies", f"""WITH a AS (SELECT step, count(*) AS records FROM (SELECT ({O.step_of(10)})::INTEGER AS step FROM (SELECT o_orderkey::VARCHAR AS rid FROM orders)) GROUP BY step)
SELECT p AS policy, step, records, round(CASE p WHEN 'full' THEN 1.0 WHEN 'split' THEN 1.0 / 11 WHEN 'halving' THEN 1.0 / 2 ** (step + 1) ELSE 1.0 / ((step + 1) * (step + 2)) END, 12) AS eps FROM (SELECT unnest(['full', 'split', 'halving', 'telescoping']) AS p), a""")
def _policies(s: SparkSession, d: str) -> DataFrame:
    """Each policy's budget in the steps in which orders arrive."""
    steps = R.table(s, d, "orders").select(R.step_by_hash(F.col("o_orderkey").cast("string"), 10).alias("step")).groupBy("step").agg(F.count(F.lit(1)).alias("records"))
    shares = s.createDataFrame([(p, i, round(budget.policy(p, 1.0, 10, i), 12)) for p in _SHARES for i in range(11)], "policy string, step int, eps double")
    return steps.join(F.broadcast(shares), "step").select("policy", "step", "records", "eps")



query("exact_counts", cumulative("basket_type").replace("copies", "cnt"))(lambda s, d: plain(baselines.exact_counts(batches(s, d, "basket_type"), UPDATES), "cnt"))

# -- what was spent --------------------------------------------------------------------------------


@query("ledger_total", f"SELECT {UPDATES + 1} AS steps, round(0.2, 9)::DOUBLE AS spent, true AS within")
def _ledger(s: SparkSession, d: str) -> DataFrame:
    spent = types(s, d, SCARCE).spent
    return s.createDataFrame([(len(spent), round(sum(spent.values()), 9), sum(spent.values()) <= 0.2 + 1e-12)], "steps int, spent double, within boolean")


@query("privacy_audit", f"""{_STRICT}, shares AS (SELECT px.s, sum(px.eps) AS share FROM px JOIN x{UPDATES} x ON x.id = px.id WHERE EXISTS (SELECT 1 FROM px q JOIN x{UPDATES} y ON y.id = q.id WHERE q.leaf AND q.s = px.s AND y.known) GROUP BY px.s)
SELECT count(*) AS paths, round(min(share), 9) AS least, round(max(share), 9) AS most, round(max(share) * 0.2, 9) AS spent, true AS within FROM shares""")
def _audit(s: SparkSession, d: str) -> DataFrame:
    """Over the stored tree: what the counts of each root-to-leaf path cost in a step, and over all steps."""
    return audit.paths_within(types(s, d, SCARCE))


query("workload_counters", _STRICT + " " + " UNION ALL ".join(
    f"""SELECT {i} AS step, count(*) AS nodes, count(*) FILTER (est) AS established, (SELECT count(*) FROM x{i} JOIN {_LEAVES} l USING (id) WHERE known) AS leaves, count(*) FILTER (phantom AND began = {i}) AS phantoms,
    (SELECT count(*) FROM w{i} WHERE w > 0) AS held_sets, (SELECT coalesce(sum(w), 0)::BIGINT FROM w{i}) AS held_records FROM x{i} WHERE known""" for i in range(UPDATES + 1)))(lambda s, d: types(s, d, SCARCE).counters().drop("mb"))
