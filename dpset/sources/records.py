"""Set-valued records from tables: who owns which items, and which step a record arrives in."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.functions.taxonomy import Taxonomy, index_items
from dpset.operators.storage import stored

#: Universes of at most this many items are broadcast to the records; larger ones are joined by shuffle.
MOST_BROADCAST_ITEMS = 1_000_000
#: Records over universes of at most this many items are collected as the bits of a number.
MOST_BITS = 64


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass(frozen=True)
class View:
    """Pairs (rid, item) of a table, and its public universe (one row an item)."""

    name: str
    fan_outs: tuple[int, ...]


VIEWS = {v.name: v for v in (
    View("basket_type", (3, 6, 2)), View("basket_brand", (5, 4, 10)), View("basket_name", (4, 8, 10)), View("basket_part", (10,)), View("basket_supplier", (10,)),
    View("customer_brand", (5,)), View("customer_type", (3,)), View("user_type", (5,)), View("userday_type", (5, 2)), View("userday_bucket", (10, 5)), View("doc_word", (10,)),
)}
BUCKETS = 1024
#: The public list of event types. A list read off the events would tell which of them occur.
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def pairs(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """rid, item (strings; not distinct). Only the columns that are needed reach the scans."""
    line = lambda: table(spark, sf_dir, "lineitem")
    rid = F.col("l_orderkey").cast("string").alias("rid")
    if view in ("basket_type", "basket_brand", "basket_name"):
        part = table(spark, sf_dir, "part").select("p_partkey", F.col({"basket_type": "p_type", "basket_brand": "p_brand", "basket_name": "p_name"}[view]).alias("item"))
        return line().select(rid, "l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey")).select("rid", "item")
    if view == "basket_part":
        return line().select(rid, F.col("l_partkey").cast("string").alias("item"))
    if view == "basket_supplier":
        return line().select(rid, F.col("l_suppkey").cast("string").alias("item"))
    if view in ("customer_brand", "customer_type"):
        part = table(spark, sf_dir, "part").select("p_partkey", F.col("p_brand" if view == "customer_brand" else "p_type").alias("item"))
        orders = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").cast("string").alias("rid"))
        return line().select("l_orderkey", "l_partkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey")).select("rid", "item")
    if view == "user_type":
        return table(spark, sf_dir, "events").select(F.col("user_id").cast("string").alias("rid"), F.col("event_type").alias("item"))
    if view in ("userday_type", "userday_bucket"):
        day = F.concat_ws(":", F.col("user_id").cast("string"), F.to_date("ts").cast("string")).alias("rid")
        k = (F.get_json_object("props", "$.k").cast("int") / 10).cast("int")
        item = F.col("event_type") if view == "userday_type" else F.concat_ws(":", "event_type", k.cast("string"))
        return table(spark, sf_dir, "events").select(day, item.alias("item"))
    if view == "doc_word":
        words = F.explode(F.array_distinct(F.split(F.col("text"), " "))).alias("w")
        return table(spark, sf_dir, "documents").select(F.col("doc_id").cast("string").alias("rid"), words).where("w <> ''").select("rid", word_bucket(F.col("w")).cast("string").alias("item"))
    raise ValueError(f"no such view: {view}")


def word_bucket(word: Column, buckets: int = BUCKETS) -> Column:
    """A public universe of a fixed size for words: a vocabulary read off the data would give data away."""
    return F.pmod(F.conv(F.substring(F.md5(word), 1, 8), 16, 10).cast("long"), F.lit(buckets)).cast("int")


def universe(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """One row an item, from dimension tables or fixed lists only."""
    if view in ("basket_type", "customer_type"):
        return table(spark, sf_dir, "part").select(F.col("p_type").alias("item")).distinct()
    if view in ("basket_brand", "customer_brand"):
        return table(spark, sf_dir, "part").select(F.col("p_brand").alias("item")).distinct()
    if view == "basket_name":
        return table(spark, sf_dir, "part").select(F.col("p_name").alias("item")).distinct()
    if view == "basket_part":
        return table(spark, sf_dir, "part").select(F.col("p_partkey").cast("string").alias("item")).distinct()
    if view == "basket_supplier":
        return table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("string").alias("item")).distinct()
    if view in ("userday_type", "user_type"):
        return _listed(spark, EVENT_TYPES)
    if view == "userday_bucket":
        return _listed(spark, [f"{x}:{k}" for x in EVENT_TYPES for k in range(10)])
    if view == "doc_word":
        return spark.range(BUCKETS).select(F.col("id").cast("string").alias("item"))
    raise ValueError(f"no such view: {view}")


def _listed(spark: SparkSession, items: Iterable[str]) -> DataFrame:
    """One row an item of a fixed list, without Python in tasks."""
    return spark.range(1).select(F.explode(F.array(*[F.lit(x) for x in items])).alias("item"))


def item_index(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    numeric = view in ("basket_part", "basket_supplier", "doc_word")
    return index_items(universe(spark, sf_dir, view), "item", F.col("item").cast("long") if numeric else None)


def from_pairs(owned: DataFrame, index: DataFrame, unknown: str = "drop") -> DataFrame:
    """rid, items (sorted, distinct, not empty). An index of up to MOST_BROADCAST_ITEMS items is broadcast, a larger one joined by shuffle. Null items are ignored, null ids refused; an item outside the universe is dropped, refused (``error``), or takes the index after the last (``other``)."""
    clean = owned.where("item IS NOT NULL").withColumn("rid", F.coalesce("rid", F.raise_error(F.lit("a record without an id"))))
    n_items = index.count()
    index = F.broadcast(index) if n_items <= MOST_BROADCAST_ITEMS else index
    if unknown == "drop":
        known = clean.join(index, "item")
    else:
        instead = F.raise_error(F.lit("an item outside the universe")) if unknown == "error" else F.lit(n_items)
        known = clean.join(index, "item", "left").withColumn("idx", F.coalesce("idx", instead.cast("int")))
    most = n_items + (unknown == "other")
    if most <= MOST_BITS:
        # A bit an item: sums of fixed width instead of a set for each record.
        bits = known.groupBy("rid").agg(F.expr("bit_or(shiftleft(1L, cast(idx AS int)))").alias("bits"))
        return bits.select("rid", F.expr(f"filter(sequence(0, {max(most, 1) - 1}), x -> getbit(bits, x) = 1)").alias("items"))
    return known.groupBy("rid").agg(F.array_sort(F.collect_set(F.col("idx").cast("int"))).alias("items"))


def records(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    # The index is made once, to be counted and joined.
    return from_pairs(pairs(spark, sf_dir, view), stored(item_index(spark, sf_dir, view)))


def taxonomy_of(spark: SparkSession, sf_dir: str, view: str, fan_out: int) -> Taxonomy:
    return Taxonomy(universe(spark, sf_dir, view).count(), fan_out)


def bound_contributions(rows: DataFrame, most: int) -> DataFrame:
    """At most ``most`` items a record, chosen by a hash of record and item."""
    keyed = F.array_sort(F.transform("items", lambda x: F.struct(F.md5(F.concat_ws("|", F.col("rid"), x.cast("string"))).alias("k"), x.alias("x"))))
    return rows.withColumn("items", F.array_sort(F.transform(F.slice(keyed, 1, most), lambda s: s["x"])))


def step_by_hash(rid: Column, updates: int) -> Column:
    """Bucket of md5(rid) among 90: 40 of them are step 0, the others are dealt over steps 1 to ``updates``, so every record has a step.

    With 50 updates an update holds a fortieth of the initial load, as in the published experiments; with fewer it holds more.
    """
    bucket = F.pmod(F.conv(F.substring(F.md5(rid), 1, 8), 16, 10).cast("long"), F.lit(90)).cast("int")
    return F.when(bucket < 40, 0).otherwise(1 + F.pmod(bucket - 40, F.lit(updates)) if updates else F.lit(0))


def fewer_updates(data: DataFrame, updates: int) -> DataFrame:
    """Batches of step_by_hash with 50 updates (a bucket each), dealt over fewer: the steps that step_by_hash gives. Sets of buckets that meet in a step stay rows of their own."""
    return data.withColumn("step", F.when(F.col("step") == 0, 0).otherwise(1 + F.pmod(F.col("step") - 1, F.lit(updates))).cast("int"))


def step_by_day(rid: Column) -> Column:
    """Records named id:yyyy-MM-dd in January 2024: days 1 to 13 are step 0, each later day a step."""
    return F.greatest(F.lit(0), F.dayofmonth(F.to_date(F.substring_index(rid, ":", -1))) - 13)


def step_by_month(date: Column) -> Column:
    """Before 1998: step 0; then a step a month."""
    return F.greatest(F.lit(0), (F.year(date) - 1998) * 12 + F.month(date))


def group_sets(rows: DataFrame) -> DataFrame:
    """step, items, cnt: equal sets counted once, with partial sums before the shuffle."""
    return rows.where("step IS NOT NULL AND size(items) > 0").groupBy("step", "items").agg(F.count(F.lit(1)).alias("cnt"))


def batches(spark: SparkSession, sf_dir: str, view: str, updates: int) -> DataFrame:
    """Grouped sets of all records of a view with hash steps."""
    return group_sets(records(spark, sf_dir, view).withColumn("step", step_by_hash(F.col("rid"), updates)))


def growing_customers(spark: SparkSession, sf_dir: str, updates: int) -> DataFrame:
    """step, items, cnt: customers that grow. The items a customer buys in a step are a record of that step; orders before 1998 are
    step 0, later months are dealt in order over the updates (the last one takes what is beyond)."""
    part = table(spark, sf_dir, "part").select("p_partkey", F.col("p_brand").alias("item"))
    month = step_by_month(F.col("o_orderdate"))
    most = 44
    step = F.when(month == 0, 0).otherwise(F.least(F.floor((month - 1) * updates / F.lit(most)).cast("int") + 1, F.lit(updates)))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", F.concat_ws("@", F.col("o_custkey").cast("string"), step.cast("string")).alias("rid"))
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    owned = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey")).select("rid", "item")
    rows = from_pairs(owned, item_index(spark, sf_dir, "customer_brand"))
    return group_sets(rows.withColumn("step", F.substring_index("rid", "@", -1).cast("int")))


def daily_sets(events: DataFrame) -> DataFrame:
    """step, items, cnt of events (user_id, ts, event_type): a user's day is a record, its step as in step_by_day."""
    day = F.concat_ws(":", F.col("user_id").cast("string"), F.date_format("ts", "yyyy-MM-dd")).alias("rid")
    place = F.array_position(F.array(*[F.lit(x) for x in EVENT_TYPES]), F.col("event_type"))
    rows = events.select(day, (place - 1).cast("int").alias("x")).where("x >= 0").groupBy("rid").agg(F.array_sort(F.collect_set("x")).alias("items"))
    return group_sets(rows.withColumn("step", step_by_day(F.col("rid"))))


def all_sets(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """items, cnt of all records of a view, for releases without steps."""
    return records(spark, sf_dir, view).where("size(items) > 0").groupBy("items").agg(F.count(F.lit(1)).alias("cnt"))
