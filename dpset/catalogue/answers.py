"""Counting queries over releases and the measures of a release."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset import oracles as O
from dpset.catalogue.common import EXACT, SCARCE, UPDATES, all_sets, batches, num, query, taxonomy, text, types
from dpset.catalogue.releases import _STRICT
from dpset.operators import counting, psum

N_QUERIES, LONGEST = 200, 3
ALL_OF = "len(list_filter(q.items, lambda x: NOT list_contains(t.items, x))) = 0"
_SETS, _Q = f"WITH {O.sets('basket_type', UPDATES)}", O.workload(N_QUERIES, LONGEST, 6)


def type_queries(s: SparkSession, d: str) -> DataFrame:
    return counting.random_workload(s, taxonomy(s, d, "basket_type", 3), N_QUERIES, LONGEST)


def type_rows(s: SparkSession, d: str) -> DataFrame:
    return types(s, d, EXACT).releases[UPDATES].select("items", "copies")


def _answers(test: str) -> str:
    return f"{_SETS}, {_Q}, t AS (SELECT items, sum(cnt)::BIGINT AS copies FROM b GROUP BY items) SELECT qid, coalesce(sum(copies) FILTER ({test}), 0)::BIGINT AS answer FROM q, t GROUP BY qid"


query("random_queries", f"WITH {_Q} SELECT qid, array_to_string(items, ',') AS items FROM q")(lambda s, d: type_queries(s, d).select("qid", text().alias("items")))
_TESTS = {"superset": ALL_OF, "any": "list_has_any(q.items, t.items)", "equal": "q.items = t.items"}
for _kind, _test in _TESTS.items():
    query(f"count_{_kind}", _answers(_test))(lambda s, d, k=_kind: counting.count_matching(type_rows(s, d), type_queries(s, d), "copies", k))
query("count_bitmask", _answers(ALL_OF))(lambda s, d: counting.count_bitmask(type_rows(s, d), type_queries(s, d), "copies"))
query("count_inverted_index", _answers(ALL_OF))(lambda s, d: counting.count_inverted(type_rows(s, d), type_queries(s, d), "copies"))


@query("count_by_step", f"{_SETS}, {_Q} SELECT qid, k::INTEGER AS step, coalesce(sum(cnt) FILTER ({ALL_OF} AND t.step <= k), 0)::BIGINT AS answer FROM q, range({UPDATES + 1}) z(k), b t GROUP BY 1, 2")
def _by_step(s: SparkSession, d: str) -> DataFrame:
    return counting.count_matching(types(s, d, EXACT).all_releases(), type_queries(s, d), "copies", by=("step",))


@query("count_range", f"{_SETS}, {_Q} SELECT qid, coalesce(sum(cnt) FILTER ({ALL_OF}), 0)::DOUBLE AS answer FROM q, (SELECT * FROM b WHERE step BETWEEN 2 AND 4) t GROUP BY 1")
def _range(s: SparkSession, d: str) -> DataFrame:
    """Answers for steps 2 to 4, from differences of running sums."""
    sums = psum.between(psum.by_items(types(s, d, EXACT).all_counts()), 2, 4, "items")
    return counting.count_matching(sums, type_queries(s, d), "psum").select("qid", F.col("answer").cast("double").alias("answer"))


@query("count_large_workload", f"{_SETS}, {O.workload(12_000, LONGEST, 6)}, t AS (SELECT items, sum(cnt)::BIGINT AS copies FROM b GROUP BY items) SELECT qid, coalesce(sum(copies) FILTER (list_has_any(q.items, t.items)), 0)::BIGINT AS answer FROM q, t GROUP BY qid")
def _large(s: SparkSession, d: str) -> DataFrame:
    """More queries than are broadcast."""
    q = counting.random_workload(s, taxonomy(s, d, "basket_type", 3), 12_000, LONGEST)
    return counting.count_matching(type_rows(s, d), q, "copies", "any")


_T = f"WITH {O.all_sets('basket_brand')}"
query("item_support", f"{_T} SELECT item, sum(cnt)::BIGINT AS support FROM (SELECT unnest(items) AS item, cnt FROM t) GROUP BY 1")(lambda s, d: counting.item_support(all_sets(s, d, "basket_brand"), "cnt"))
query("pair_support", f"{_T}, e AS (SELECT s, cnt, unnest(items) AS x FROM t) SELECT p.x AS a, q.x AS b, sum(p.cnt)::BIGINT AS support FROM e p JOIN e q ON p.s = q.s AND p.x < q.x GROUP BY 1, 2")(
    lambda s, d: counting.pair_support(all_sets(s, d, "basket_brand"), "cnt")
)
query("top_itemsets", f"{_T} SELECT s AS items, cnt FROM t ORDER BY cnt DESC, s LIMIT 20")(lambda s, d: counting.top_itemsets(all_sets(s, d, "basket_brand"), "cnt", 20).select(text().alias("items"), "cnt"))

# -- measures --------------------------------------------------------------------------------------

_ERRORS = f"""{_STRICT}, {_Q}, t AS (SELECT items, sum(cnt)::BIGINT AS cnt FROM b GROUP BY items),
r AS (SELECT list_transform(string_split(s, ','), lambda x: x::INTEGER) AS items, copies FROM rel WHERE step = {UPDATES}),
own AS (SELECT qid, coalesce(sum(cnt) FILTER ({ALL_OF}), 0)::DOUBLE AS truth FROM q, t GROUP BY qid),
public AS (SELECT q.qid, coalesce(sum(copies) FILTER ({ALL_OF.replace('t.items', 'r.items')}), 0)::DOUBLE AS noisy FROM q LEFT JOIN r ON true GROUP BY q.qid)
SELECT qid, truth, noisy, round(abs(noisy - truth) / greatest(truth, 0.001 * (SELECT sum(cnt) FROM t)), 6) AS error FROM own JOIN public USING (qid)"""


@query("relative_error", _ERRORS)
def _relative_error(s: SparkSession, d: str) -> DataFrame:
    truth = batches(s, d, "basket_type").groupBy("items").agg(F.sum("cnt").alias("cnt"))
    q, floor = type_queries(s, d), 0.001 * (truth.agg(F.sum("cnt")).first()[0] or 0)
    noisy = counting.count_matching(types(s, d, SCARCE).releases[UPDATES].select("items", "copies"), q, "copies")
    return counting.relative_error(counting.count_matching(truth, q, "cnt"), noisy, floor).select("qid", "truth", "noisy", num("error").alias("error"))


@query("fidelity_l1", f"""{_STRICT}, t AS (SELECT s, sum(cnt)::BIGINT AS cnt FROM b GROUP BY s),
j AS (SELECT coalesce(cnt, 0) AS t, coalesce(copies, 0) AS c FROM t FULL JOIN (SELECT s, copies FROM rel WHERE step = {UPDATES}) r ON r.s = t.s)
SELECT sum(t)::BIGINT AS records, sum(c)::BIGINT AS copies, sum(abs(t - c))::BIGINT AS l1, round(count(*) FILTER (t > 0 AND c > 0) / greatest(count(*) FILTER (c > 0), 1), 6) AS precision,
    round(count(*) FILTER (t > 0 AND c > 0) / greatest(count(*) FILTER (t > 0), 1), 6) AS recall FROM j""")
def _fidelity(s: SparkSession, d: str) -> DataFrame:
    truth = batches(s, d, "basket_type").groupBy("items").agg(F.sum("cnt").alias("cnt"))
    return counting.fidelity(truth, types(s, d, SCARCE).releases[UPDATES]).select("records", "copies", "l1", num("precision").alias("precision"), num("recall").alias("recall"))


query("workload_records_visited", f"{_SETS} SELECT sum(cnt)::BIGINT AS one_pass, sum(cnt * ({UPDATES} + 1 - step))::BIGINT AS full_refresh FROM b")(lambda s, d: counting.records_visited(batches(s, d, "basket_type"), UPDATES))
_POINTS = "SELECT i * 100.0 AS x, 3 + 0.02 * i * 100.0 + (i % 3) * 0.1 AS y FROM range(5, 10) t(i)"


@query("linearity_fit", f"SELECT round(regr_slope(y, x), 6) AS slope, round(regr_intercept(y, x), 6) AS intercept, round(regr_r2(y, x), 6) AS r2 FROM ({_POINTS})")
def _linearity(s: SparkSession, d: str) -> DataFrame:
    points = s.range(5, 10).select((F.col("id") * 100.0).alias("x"), (3 + 0.02 * F.col("id") * 100.0 + (F.col("id") % 3) * 0.1).alias("y"))
    return counting.linearity(points, "x", "y").select(*[num(c).alias(c) for c in ("slope", "intercept", "r2")])
