"""Relational operators around the method: joins, aggregates, windows, sets, functions, sources and sinks."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dpset.operators.storage import shared_dir
from dpset.sources.records import table


def register(query: Callable) -> None:
    """Name each operator, with its SQL where there is some."""
    for f in (_joins, _aggregates, _windows, _sets, _functions, _user_functions, _files):
        f(query)


def _joins(query: Callable) -> None:
    T = table
    line = lambda s, d: T(s, d, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    part = lambda s, d: T(s, d, "part").select("p_partkey", "p_brand")
    query("join_inner", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")(lambda s, d: line(s, d).join(part(s, d), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n")))
    query("join_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")(
        lambda s, d: T(s, d, "customer").select("c_nationkey").join(F.broadcast(T(s, d, "nation").select("n_nationkey", "n_name")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))
    )
    query("join_left", "SELECT o_orderkey, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")(lambda s, d: T(s, d, "orders").select("o_orderkey").join(line(s, d).groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n")), F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("n", F.lit(0)).cast("long").alias("n")))
    query("join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS a, b.n AS b FROM (SELECT l_partkey % 50 AS k, count(*) AS n FROM lineitem GROUP BY 1 HAVING k < 40) a FULL JOIN (SELECT p_partkey % 60 AS k, count(*) AS n FROM part GROUP BY 1) b ON a.k = b.k")(
        lambda s, d: line(s, d).groupBy((F.col("l_partkey") % 50).alias("k")).agg(F.count(F.lit(1)).alias("a")).where("k < 40").join(part(s, d).groupBy((F.col("p_partkey") % 60).alias("k")).agg(F.count(F.lit(1)).alias("b")), "k", "full").select("k", "a", "b")
    )
    query("join_semi", "SELECT p_partkey, p_brand FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 45)")(lambda s, d: part(s, d).join(line(s, d).where("l_quantity > 45").select("l_partkey"), F.col("p_partkey") == F.col("l_partkey"), "left_semi"))
    query("join_anti", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")(lambda s, d: T(s, d, "orders").select("o_orderkey").join(line(s, d).select("l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti"))
    query("join_cross", "SELECT r_name, k::INTEGER AS step FROM region, range(5) t(k)")(lambda s, d: T(s, d, "region").select("r_name").crossJoin(s.range(5).select(F.col("id").cast("int").alias("step"))))
    query("join_range_taxonomy", "SELECT p_partkey, k AS node FROM part JOIN (SELECT unnest(range((max(p_partkey) // 200 + 1)::BIGINT)) AS k FROM part) ON p_partkey BETWEEN k * 200 AND k * 200 + 199")(
        # An interval of fixed width is an equality on its number.
        lambda s, d: part(s, d).withColumn("k", F.floor(F.col("p_partkey") / 200)).join(s.range(_intervals(part(s, d), 200)).select(F.col("id").alias("node")), F.col("k") == F.col("node")).select("p_partkey", "node")
    )
    query("join_interval_events", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE")(_interval_join)
    query("join_asof_state", "SELECT e.event_id, max(k) AS step FROM events e JOIN range(30) t(k) ON k * 3 <= day(e.ts) GROUP BY 1")(_asof_join)
    query("join_theta_superset", "SELECT q.k AS qid, count(*) AS n FROM range(1, 8) q(k) JOIN (SELECT user_id, bit_or(1 << (ascii(event_type) % 5)) AS m FROM events GROUP BY 1) e ON (e.m & q.k) = q.k GROUP BY 1")(
        lambda s, d: T(s, d, "events").select("user_id", F.call_function("shiftleft", F.lit(1).cast("long"), (F.ascii("event_type") % 5)).alias("b")).groupBy("user_id").agg(F.bit_or("b").alias("m")).join(F.broadcast(s.range(1, 8).select(F.col("id").alias("qid"))), F.col("m").bitwiseAND(F.col("qid")) == F.col("qid")).groupBy("qid").agg(F.count(F.lit(1)).alias("n"))
    )


def _intervals(part: DataFrame, width: int) -> int:
    """How many intervals from 0 on hold all keys."""
    most = part.agg(F.max("p_partkey")).first()[0]
    return 0 if most is None else most // width + 1


def _interval_join(s: SparkSession, d: str) -> DataFrame:
    """Pairs of one user's events within 30 minutes: each later event meets its own and the previous time slice only."""
    e = table(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    width = 30 * 60 * 1_000_000
    slot = F.floor(F.col("t") / width)
    a = e.select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("t").alias("ta"), F.explode(F.array(slot, slot + 1)).alias("slot"))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("t").alias("tb"), slot.alias("s"))
    return a.join(b, (F.col("u") == F.col("user_id")) & (F.col("slot") == F.col("s")) & (F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + width)).select("a", "b")


def _asof_join(s: SparkSession, d: str) -> DataFrame:
    """The last state version not after each event: both sides in one ordered stream per slice, the version carried forward."""
    versions = s.range(30).select(F.col("id").alias("step"), (F.col("id") * 3).alias("day"), F.lit(None).cast("long").alias("event_id"))
    events = table(s, d, "events").select(F.lit(None).cast("long").alias("step"), F.dayofmonth("ts").cast("long").alias("day"), "event_id")
    # Only the versions are ordered: events look theirs up by day.
    days = s.range(32).select(F.col("id").alias("day"))
    steps = days.join(F.broadcast(versions.select("step", F.col("day").alias("from"))), F.col("from") <= F.col("day")).groupBy("day").agg(F.max("step").alias("step"))
    return events.select("event_id", "day").join(F.broadcast(steps), "day").select("event_id", "step")


def _aggregates(query: Callable) -> None:
    def events(s: SparkSession, d: str) -> DataFrame:
        return table(s, d, "events").select("event_type", (F.col("user_id") % 3).alias("g"), "user_id")

    e = "(SELECT event_type, user_id % 3 AS g, user_id FROM events)"
    n = lambda: F.count(F.lit(1)).alias("n")
    query("agg_collect_set", "SELECT user_id, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items FROM events GROUP BY 1")(lambda s, d: events(s, d).groupBy("user_id").agg(F.array_join(F.array_sort(F.collect_set("event_type")), ",").alias("items")))
    query("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS n FROM events GROUP BY 1")(lambda s, d: events(s, d).groupBy("event_type").agg(F.countDistinct("user_id").alias("n")))
    query("agg_approx_distinct")(lambda s, d: events(s, d).groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("n")))
    for kind in ("rollup", "cube"):
        query(f"agg_{kind}", f"SELECT event_type, g, count(*) AS n FROM {e} GROUP BY {kind.upper()}(event_type, g)")(lambda s, d, k=kind: getattr(events(s, d), k)("event_type", "g").agg(n()))
    query("agg_grouping_sets", f"SELECT event_type, g, count(*) AS n FROM {e} GROUP BY GROUPING SETS ((event_type), (g))")(lambda s, d: s.sql("SELECT event_type, g, count(*) AS n FROM {e} GROUP BY GROUPING SETS ((event_type), (g))", e=events(s, d)))
    query("agg_pivot", f"SELECT event_type, count(*) FILTER (g = 0) AS g0, count(*) FILTER (g = 1) AS g1, count(*) FILTER (g = 2) AS g2 FROM {e} GROUP BY 1")(lambda s, d: events(s, d).groupBy("event_type").pivot("g", [0, 1, 2]).agg(n()).select("event_type", *[F.coalesce(str(i), F.lit(0)).alias(f"g{i}") for i in range(3)]))
    query("agg_filter", f"SELECT event_type, count(*) FILTER (g = 1) AS ones, sum(CASE WHEN g = 2 THEN user_id ELSE 0 END)::BIGINT AS twos FROM {e} GROUP BY 1")(lambda s, d: events(s, d).groupBy("event_type").agg(F.count_if(F.col("g") == 1).alias("ones"), F.sum(F.when(F.col("g") == 2, F.col("user_id")).otherwise(0)).alias("twos")))
    query("agg_regr", "SELECT round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(regr_r2(l_extendedprice, l_quantity), 4) AS r2 FROM lineitem")(lambda s, d: table(s, d, "lineitem").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), F.round(F.regr_r2("l_extendedprice", "l_quantity"), 4).alias("r2")))
    query("agg_percentile", "SELECT round(quantile_cont(l_quantity, 0.5), 6) AS median, round(quantile_cont(l_quantity, 0.9), 6) AS p90 FROM lineitem")(lambda s, d: table(s, d, "lineitem").agg(F.round(F.percentile("l_quantity", 0.5), 6).alias("median"), F.round(F.percentile("l_quantity", 0.9), 6).alias("p90")))


def _windows(query: Callable) -> None:
    own = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
    sql = "PARTITION BY user_id ORDER BY ts, event_id"
    rows = lambda s, d: table(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    for name, text, column in (
        ("win_prefix", f"count(*) OVER ({sql} ROWS UNBOUNDED PRECEDING)", lambda: F.count(F.lit(1)).over(own().rowsBetween(Window.unboundedPreceding, 0))),
        ("win_lag", f"event_id - lag(event_id) OVER ({sql})", lambda: F.col("event_id") - F.lag("event_id").over(own())),
        ("win_rank", "rank() OVER (PARTITION BY user_id ORDER BY event_type)", lambda: F.rank().over(Window.partitionBy("user_id").orderBy("event_type")).cast("long")),
        ("win_dense_rank", "dense_rank() OVER (PARTITION BY user_id ORDER BY event_type)", lambda: F.dense_rank().over(Window.partitionBy("user_id").orderBy("event_type")).cast("long")),
        ("win_ntile", f"ntile(4) OVER ({sql})", lambda: F.ntile(4).over(own()).cast("long")),
        ("win_rows_frame", f"sum(event_id % 7) OVER ({sql} ROWS BETWEEN 6 PRECEDING AND CURRENT ROW)::BIGINT", lambda: F.sum(F.col("event_id") % 7).over(own().rowsBetween(-6, 0))),
        ("win_range_frame", "count(*) OVER (PARTITION BY user_id ORDER BY day(ts) RANGE BETWEEN 2 PRECEDING AND CURRENT ROW)", lambda: F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.dayofmonth("ts")).rangeBetween(-2, 0))),
        ("win_first_last", f"last_value(event_id) OVER ({sql} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) - first_value(event_id) OVER ({sql} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", lambda: F.last("event_id").over(own().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)) - F.first("event_id").over(own().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))),
    ):
        query(name, f"SELECT event_id, {text} AS x FROM events")(lambda s, d, c=column: rows(s, d).select("event_id", c().alias("x")))


def _sets(query: Callable) -> None:
    a = lambda s, d: table(s, d, "lineitem").where("l_quantity < 10").select("l_partkey")
    b = lambda s, d: table(s, d, "lineitem").where("l_quantity > 40").select("l_partkey")
    left, right = "SELECT l_partkey FROM lineitem WHERE l_quantity < 10", "SELECT l_partkey FROM lineitem WHERE l_quantity > 40"
    for name, word, f in (
        ("set_union", "UNION", lambda x, y: x.union(y).distinct()), ("set_union_all", "UNION ALL", lambda x, y: x.union(y)), ("set_intersect", "INTERSECT", lambda x, y: x.intersect(y)),
        ("set_intersect_all", "INTERSECT ALL", lambda x, y: x.intersectAll(y)), ("set_except", "EXCEPT", lambda x, y: x.subtract(y)), ("set_except_all", "EXCEPT ALL", lambda x, y: x.exceptAll(y)),
    ):
        query(name, f"{left} {word} {right}")(lambda s, d, g=f: g(a(s, d), b(s, d)))
    query("sort_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")(lambda s, d: table(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25))
    query("limit_per_group", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")(
        lambda s, d: table(s, d, "orders").select("o_custkey", "o_orderkey", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")).alias("r")).where("r <= 3").drop("r")
    )
    query("sample_hash", "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 8))::BIGINT % 100 < 7")(lambda s, d: table(s, d, "orders").select("o_orderkey").where(F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 8), 16, 10).cast("long") % 100 < 7))


def _functions(query: Callable) -> None:
    query("fn_array", "SELECT user_id, len(i) AS size, list_contains(i, 3) AS has, list_sum(list_filter(i, lambda x: x > 1))::BIGINT AS total, array_to_string(list_transform(i, lambda x: x * 2), ',') AS twice FROM (SELECT user_id, list_sort(list(DISTINCT event_id % 5)) AS i FROM events GROUP BY 1)")(
        lambda s, d: table(s, d, "events").groupBy("user_id").agg(F.array_sort(F.collect_set(F.col("event_id") % 5)).alias("i")).select("user_id", F.size("i").cast("long").alias("size"), F.array_contains("i", F.lit(3).cast("long")).alias("has"), F.nullif(F.aggregate(F.filter("i", lambda x: x > 1), F.lit(0).cast("long"), lambda a, x: a + x), F.lit(0).cast("long")).alias("total"), F.array_join(F.transform("i", lambda x: (x * 2).cast("string")), ",").alias("twice"))
    )
    query("fn_map", "SELECT event_type, k, count(*) AS n FROM (SELECT event_type, user_id % 4 AS k FROM events) GROUP BY 1, 2 HAVING count(*) > 1")(
        lambda s, d: table(s, d, "events").groupBy("event_type", (F.col("user_id") % 4).alias("k")).agg(F.count(F.lit(1)).alias("n")).groupBy("event_type").agg(F.map_filter(F.map_from_entries(F.collect_list(F.struct("k", "n"))), lambda _, v: v > 1).alias("m")).select("event_type", F.explode("m").alias("k", "n"))
    )
    query("fn_json", "SELECT event_id, json_extract_string(props, '$.k')::INTEGER AS k FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))
    query("fn_string", "SELECT p_partkey, upper(p_brand) AS up, substr(md5(p_name), 1, 8) AS h, lpad(p_partkey::VARCHAR, 8, '0') AS padded, p_brand || '/' || p_type AS joined, p_name LIKE '%a%' AS has_a FROM part")(
        lambda s, d: table(s, d, "part").select("p_partkey", F.upper("p_brand").alias("up"), F.substring(F.md5("p_name"), 1, 8).alias("h"), F.lpad(F.col("p_partkey").cast("string"), 8, "0").alias("padded"), F.concat_ws("/", "p_brand", "p_type").alias("joined"), F.col("p_name").like("%a%").alias("has_a"))
    )
    query("fn_date", "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS days, year(o_orderdate) AS y FROM orders")(
        lambda s, d: table(s, d, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.year("o_orderdate").cast("long").alias("y"))
    )
    query("fn_math", "SELECT i AS id, round(ln(i + 1), 6) AS a, round(exp(i % 200 / 100.0), 6) AS b, floor(i / 7)::BIGINT AS c, sign(i - 50)::INTEGER AS d, round(sqrt(i), 6) AS e, bit_count(i)::INTEGER AS f FROM (SELECT o_orderkey AS i FROM orders)")(
        lambda s, d: table(s, d, "orders").select(F.col("o_orderkey").alias("id")).select("id", F.round(F.log(F.col("id") + 1), 6).alias("a"), F.round(F.exp(F.col("id") % 200 / 100.0), 6).alias("b"), F.floor(F.col("id") / 7).alias("c"), F.signum(F.col("id") - 50).cast("int").alias("d"), F.round(F.sqrt("id"), 6).alias("e"), F.bit_count("id").cast("int").alias("f"))
    )


def _user_functions(query: Callable) -> None:
    @query("udf_sql", "SELECT i AS id, (i % 7) * 2 + 1 AS x FROM range(100) t(i)")
    def udf_sql(s: SparkSession, d: str) -> DataFrame:
        s.sql("CREATE OR REPLACE TEMPORARY FUNCTION dpset_odd(i BIGINT) RETURNS BIGINT RETURN (i % 7) * 2 + 1")
        return s.range(100).selectExpr("id", "dpset_odd(id) AS x")

    @query("udf_pandas", "SELECT i AS id, round(i / 3.0, 6) AS x FROM range(100) t(i)")
    def udf_pandas(s: SparkSession, d: str) -> DataFrame:
        third = F.pandas_udf(_third, "double")
        return s.range(100).select("id", F.round(third("id"), 6).alias("x"))

    @query("udaf_rel_error", "SELECT i % 5 AS g, round(avg(abs(i - 50) / greatest(50.0, 1)), 6) AS error FROM range(100) t(i) GROUP BY 1")
    def udaf_rel_error(s: SparkSession, d: str) -> DataFrame:
        mean = F.pandas_udf(_mean_error, "double")
        return s.range(100).groupBy((F.col("id") % 5).alias("g")).agg(F.round(mean(F.col("id").cast("double")), 6).alias("error"))

    @query("udtf_taxonomy", "SELECT l::INTEGER AS level, o::INTEGER AS ordinal FROM (VALUES (0, 7), (1, 3), (2, 1)) w(l, n), LATERAL (SELECT unnest(range(n)) AS o)")
    def udtf_taxonomy(s: SparkSession, d: str) -> DataFrame:
        return F.udtf(TaxonomyNodes, returnType="level int, ordinal int")(F.lit(7), F.lit(3))


def _third(x: pd.Series) -> pd.Series:
    return x / 3.0


def _mean_error(x: pd.Series) -> float:
    return float(((x - 50.0).abs() / 50.0).mean())


class TaxonomyNodes:
    """The nodes of a small taxonomy, for SQL users."""

    def eval(self, n: int, fan_out: int):
        level, width = 0, n
        while True:
            for o in range(width):
                yield level, o
            if width == 1:
                return
            level, width = level + 1, -(-width // fan_out)


def _files(query: Callable) -> None:
    sql = "SELECT l_orderkey, array_to_string(list_sort(list(DISTINCT l_partkey)), ' ') AS items FROM lineitem GROUP BY 1"

    def sets(s: SparkSession, d: str) -> DataFrame:
        return table(s, d, "lineitem").groupBy("l_orderkey").agg(F.array_join(F.array_sort(F.collect_set("l_partkey")), " ").alias("items"))

    for kind in ("parquet", "csv", "json", "orc"):

        def round_trip(s: SparkSession, d: str, kind: str = kind) -> DataFrame:
            path, df = shared_dir(s), sets(s, d)
            df.write.format(kind).save(path)
            return s.read.schema(df.schema).format(kind).load(path)

        query(f"io_roundtrip_{kind}", sql)(round_trip)

    @query("io_text_transactions", sql)
    def transactions(s: SparkSession, d: str) -> DataFrame:
        """Lines "id TAB items", as click and basket data come."""
        path = shared_dir(s)
        sets(s, d).select(F.concat_ws("\t", F.col("l_orderkey").cast("string"), "items").alias("value")).write.text(path)
        parts = F.split("value", "\t")
        return s.read.text(path).select(parts[0].cast("long").alias("l_orderkey"), parts[1].alias("items"))

    @query("io_partitioned_by_step", "SELECT month(o_orderdate)::INTEGER AS step, count(*) AS n FROM orders WHERE month(o_orderdate) = 3 GROUP BY 1")
    def partitioned(s: SparkSession, d: str) -> DataFrame:
        path = shared_dir(s)
        table(s, d, "orders").select("o_orderkey", F.month("o_orderdate").alias("step")).write.partitionBy("step").parquet(path)
        return s.read.parquet(path).where("step = 3").groupBy("step").agg(F.count(F.lit(1)).alias("n"))
