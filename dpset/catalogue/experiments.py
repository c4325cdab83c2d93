"""The published experiments on the given tables: error over U and eps, runtime over records and items. Seconds have no SQL."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession

from dpset import oracles as O
from dpset.catalogue.answers import ALL_OF, LONGEST, N_QUERIES
from dpset.catalogue.common import SCARCE, UPDATES, batches, num, once, query, taxonomy
from dpset.catalogue.releases import _STRICT
from dpset.config import ReleaseConfig
from dpset.functions.budget import critical_c, policy
from dpset.operators import counting, series, workloads
from dpset.operators.storage import stored
from dpset.sources.records import fewer_updates

#: The published fan-out, with thresholds above critical_c(10) = 4.41.
WIDE = ReleaseConfig(eps=1, updates=50, c1=4.5, c2=4.5)
BOUNDS, BUDGETS = (10, 30, 50), (0.5, 0.75, 1.0)


def deep(fan_out: int, c2: float) -> ReleaseConfig:
    """Settings for taxonomies of several levels: empty nodes stay fewer than their parents over all 51 tests of a series, so that the work follows the records."""
    return WIDE.but(c1=critical_c(fan_out, WIDE.updates + 1), c2=c2)


def queries_of(s: SparkSession, d: str, view: str, fan_out: int) -> DataFrame:
    return counting.random_workload(s, taxonomy(s, d, view, fan_out), N_QUERIES, LONGEST)


def errors(s: SparkSession, d: str, view: str, fan_out: int, cfg: ReleaseConfig, settings: dict[int, tuple[float, ...]], policies: tuple[str, ...] = workloads.POLICIES) -> DataFrame:
    """The grid of bounds (each with its budgets)."""
    # The records are read once, with a step for each bucket of the hash rule.
    data = batches(s, d, view, WIDE.updates)
    parts = [workloads.error_grid(s, fewer_updates(data, u), taxonomy(s, d, view, fan_out), cfg, queries_of(s, d, view, fan_out), u, eps, policies) for u, eps in settings.items()]
    return series.union(parts).withColumn("mean_error", num("mean_error", 5)).withColumn("published", num("published", 5))


# -- the same grid in SQL, for a universe that is one level of the taxonomy --------------------------


def _flat_errors(view: str, n: int, updates: int, budgets: tuple[float, ...], policies: tuple[str, ...], c: float) -> str:
    """method, policy, eps, updates, mean_error, published: each itemset's admission is the first step whose noisy backlog reaches the threshold."""
    theta = math.sqrt(2.0) * c
    rows = []
    for eps in budgets:
        for method, rules in (("incremental", ("split",)), ("refresh", policies), ("separate", policies)):
            rows += [f"('{method}', '{r}', {eps!r}::DOUBLE, {i}, {policy(r, eps, updates, i)!r}::DOUBLE)" for r in rules for i in range(updates + 1)]
    u = O.uniform("'dpset|' || i || '|' || md5(s)")
    return f"""(WITH {O.sets(view, updates)}, c AS (SELECT array_to_string(items, ',') AS s, items FROM (SELECT (SELECT list(i::INTEGER ORDER BY i) FROM range({n}) r(i) WHERE (k >> i) & 1 = 1) AS items FROM range(1, {2**n}) t(k))),
{O.workload(N_QUERIES, LONGEST, n)}, run AS (SELECT * FROM (VALUES {', '.join(rows)}) v(method, policy, eps, i, e)),
cell AS (SELECT c.s, i, coalesce(b.cnt, 0) AS n FROM c CROSS JOIN range({updates + 1}) r(i) LEFT JOIN b ON b.s = c.s AND b.step = i),
z AS (SELECT s, i, n, sum(n) OVER (PARTITION BY s ORDER BY i) AS upto, (-1.0) * sign(u - 0.5) * ln(1 - 2 * abs(u - 0.5)) AS z FROM (SELECT *, {u} AS u FROM cell)),
x AS (SELECT method, policy, eps, z.s, z.i, n, upto, z / e AS noise, CASE method WHEN 'separate' THEN n ELSE upto END + z / e >= {theta!r} / e AS over FROM z JOIN run USING (i)),
f AS (SELECT *, min(i) FILTER (over) OVER (PARTITION BY method, policy, eps, s) AS since FROM x),
v AS (SELECT method, policy, eps, s, CASE method
    WHEN 'incremental' THEN round(CASE WHEN sum(CASE WHEN i = since THEN upto + noise WHEN i > since THEN n + noise END) >= {theta!r} / max(CASE WHEN i = {updates} THEN e END) THEN sum(CASE WHEN i = since THEN upto + noise WHEN i > since THEN n + noise END) END)
    WHEN 'refresh' THEN sum(CASE WHEN i = {updates} AND over THEN round(upto + noise) END)
    ELSE sum(CASE WHEN over THEN greatest(round(n + noise), 0) END) END AS copies FROM f JOIN run USING (method, policy, eps, i) GROUP BY 1, 2, 3, 4),
rel AS (SELECT method, policy, eps, items, copies::BIGINT AS copies FROM v JOIN c USING (s) WHERE copies >= 1),
t AS (SELECT items, sum(cnt)::BIGINT AS cnt FROM b GROUP BY items), total AS (SELECT sum(cnt) AS n FROM t),
own AS (SELECT qid, q.items, coalesce(sum(cnt) FILTER ({ALL_OF}), 0) AS truth FROM q, t GROUP BY 1, 2),
public AS (SELECT g.method, g.policy, g.eps, own.qid, any_value(truth) AS truth, coalesce(sum(r.copies), 0) AS noisy FROM (SELECT DISTINCT method, policy, eps FROM run) g CROSS JOIN own
    LEFT JOIN rel r ON r.method = g.method AND r.policy = g.policy AND r.eps = g.eps AND len(list_filter(own.items, lambda x: NOT list_contains(r.items, x))) = 0 GROUP BY 1, 2, 3, 4),
e AS (SELECT method, policy, eps, avg(abs(noisy - truth) / greatest(truth, 0.001 * (SELECT n FROM total))) AS mean_error FROM public GROUP BY 1, 2, 3),
pub AS (SELECT method, policy, eps, sum(copies) / (SELECT n FROM total) AS published FROM rel GROUP BY 1, 2, 3)
SELECT e.method, e.policy, e.eps, {updates} AS updates, round(mean_error, 5) AS mean_error, round(coalesce(published, 0), 5)::DOUBLE AS published FROM e LEFT JOIN pub ON pub.method = e.method AND pub.policy = e.policy AND pub.eps = e.eps)"""


def flat_errors(view: str, n: int, settings: dict[int, tuple[float, ...]], policies: tuple[str, ...], c: float) -> str:
    return " UNION ALL ".join("SELECT * FROM " + _flat_errors(view, n, u, eps, policies, c) for u, eps in settings.items())


def _register(name: str, view: str, n: int | None, fan_out: int, cfg: ReleaseConfig, settings: dict[int, tuple[float, ...]], policies: tuple[str, ...]) -> None:
    sql = flat_errors(view, n, settings, policies, cfg.c2) if n else None
    query(name, sql)(lambda s, d: errors(s, d, view, fan_out, cfg, settings, policies))


_register("relative_error_by_u", "userday_type", 5, 10, WIDE, {u: (1.0,) for u in (10, 20, 30, 40, 50)}, ("split",))
_register("relative_error_by_eps", "userday_type", 5, 10, WIDE, {50: (0.5, 0.6, 0.7, 0.8, 0.9, 1.0)}, ("split",))
_GRID = {u: BUDGETS for u in BOUNDS}
_register("utility_userday_type", "userday_type", 5, 10, WIDE, _GRID, workloads.POLICIES)
_register("utility_basket_type", "basket_type", 6, 10, WIDE, _GRID, workloads.POLICIES)
_register("utility_userday_bucket", "userday_bucket", None, 10, deep(10, 4.5), _GRID, workloads.POLICIES)
_register("utility_basket_name", "basket_name", None, 4, deep(4, 2.0), _GRID, workloads.POLICIES)
_register("utility_basket_brand", "basket_brand", None, 5, deep(5, 2.0), _GRID, workloads.POLICIES)
_register("utility_basket_part", "basket_part", None, 10, deep(10, 4.5), _GRID, workloads.POLICIES)

_BY_STEP = f"""{_STRICT}, {O.workload(N_QUERIES, LONGEST, 6)}, k AS (SELECT k::INTEGER AS step FROM range({UPDATES + 1}) r(k)),
t AS (SELECT k.step, items, sum(cnt)::BIGINT AS cnt FROM b, k WHERE b.step <= k.step GROUP BY 1, 2), total AS (SELECT step, 0.001 * sum(cnt) AS floor FROM t GROUP BY 1),
own AS (SELECT qid, q.items, t.step, coalesce(sum(cnt) FILTER ({ALL_OF}), 0) AS truth FROM q, t GROUP BY 1, 2, 3),
r AS (SELECT step, list_transform(string_split(s, ','), lambda x: x::INTEGER) AS items, copies FROM rel),
public AS (SELECT own.qid, own.step, any_value(truth) AS truth, coalesce(sum(r.copies), 0) AS noisy FROM own LEFT JOIN r ON r.step = own.step AND len(list_filter(own.items, lambda x: NOT list_contains(r.items, x))) = 0 GROUP BY 1, 2)
SELECT 'incremental' AS method, public.step, round(avg(abs(noisy - truth) / greatest(truth, floor)), 5) AS mean_error FROM public JOIN total USING (step) GROUP BY 2"""


@query("error_by_step", _BY_STEP)
def _error_by_step(s: SparkSession, d: str) -> DataFrame:
    return _all_by_step(s, d).where("method = 'incremental'")


@query("workload_error_by_step")
def _all_by_step(s: SparkSession, d: str) -> DataFrame:
    out = workloads.errors_by_step(s, batches(s, d, "basket_type"), taxonomy(s, d, "basket_type", 3), SCARCE, queries_of(s, d, "basket_type", 3))
    return out.withColumn("mean_error", num("mean_error", 5))


@query("workload_ablations")
def _ablations(s: SparkSession, d: str) -> DataFrame:
    """variant, mean_error, published after the last update: which option costs how much."""
    from pyspark.sql import functions as F

    from dpset.catalogue.common import types
    from dpset.catalogue.releases import VARIANTS

    truth = batches(s, d, "basket_type").groupBy("items").agg(F.sum("cnt").alias("cnt"))
    n, q = truth.agg(F.sum("cnt")).first()[0] or 0, queries_of(s, d, "basket_type", 3)
    want = stored(counting.count_matching(truth, q, "cnt"))
    out = []
    for name, (cfg, _, _) in VARIANTS.items():
        release = types(s, d, cfg).releases[UPDATES].select("items", "copies")
        error = counting.relative_error(want, counting.count_matching(release, q, "copies"), 0.001 * n).agg(num(F.avg("error"), 5).alias("mean_error"))
        out.append(error.join(F.broadcast(release.agg(num(F.coalesce(F.sum("copies"), F.lit(0)) / max(n, 1), 5).alias("published")))).select(F.lit(name).alias("variant"), "mean_error", "published"))
    return series.union(out)


def universes(n_items: int) -> tuple[int, ...]:
    """Sizes up to the number of items of the table."""
    return tuple(k for k in (1_000, 2_000, 5_000, 10_000, 20_000) if k <= n_items) or (n_items,)


def by_size(s: SparkSession, d: str) -> DataFrame:
    return once(s, d, "by_size", make=lambda: workloads.runtime_by_size(s, d, "userday_bucket", 10, deep(10, 4.5)))


def by_universe(s: SparkSession, d: str) -> DataFrame:
    return once(s, d, "by_universe", make=lambda: workloads.runtime_by_universe(s, d, "basket_part", 10, deep(10, 4.5), universes(taxonomy(s, d, "basket_part", 10).n)))


query("workload_runtime_by_size")(by_size)
query("workload_runtime_by_universe")(by_universe)
query("linearity_by_size")(lambda s, d: workloads.linearity_of(by_size(s, d), "records"))
query("linearity_by_universe")(lambda s, d: workloads.linearity_of(by_universe(s, d), "items"))
