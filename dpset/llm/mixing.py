"""Mix sources to target weights with hash-threshold histograms: no sort, no sample, the same mix on every run.

Every document has a fixed 60-bit hash. Sizes are summed by source and hash bucket; the running sums show which bucket
each source's budget ends in; only that bucket is split further, level by level, until it holds one hash value. A
document is then taken once if its hash is at most its source's threshold: thresholds of growing budgets are nested,
so a larger budget keeps what a smaller one took. Budgets above the source's size take all documents once and apply
the threshold to a second copy.

Defined results: a null text has size 0; a null source is a source of its own, sorted last; rows with equal doc_id
(repeated rows, null ids) share a hash and are taken together; sources of size 0 get target 0; an empty table gives an
empty result; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dpset.llm.common import WORD_PATTERN, stored

HASH_BITS, LEVEL_BITS = 60, 12


def document_hash() -> Column:
    """60 bits of the md5 of the id as text (null: of the word null)."""
    return F.conv(F.substring(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))), 1, 15), 16, 10).cast("long")


def sized(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id, source, size (words) and hash of every row, and more of its columns."""
    return docs.select("doc_id", "source", *more, F.coalesce(F.regexp_count("text", F.lit(WORD_PATTERN)), F.lit(0)).cast("long").alias("size"), document_hash().alias("h"))


def weigh(sizes: DataFrame, weights: tuple[int, ...] = (5, 2, 1), share: tuple[int, int] = (3, 2), most: int = 2) -> DataFrame:
    """source, source_size, target of sizes (source, source_size): weights repeat over the sources in code-point order (null last).

    What exceeds ``most`` times a source's size is shared again by weight. Sources reach their limit in the order of size over weight, so
    one running sum in that order finds who does. The quotient of whole numbers is taken last, so that every engine gets the same double.
    """
    by_name = Window.partitionBy().orderBy(F.col("source").asc_nulls_last())
    place = F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1
    rows = sizes.withColumn("w", F.element_at(F.array(*[F.lit(w).cast("long") for w in weights]), place))
    by_room = Window.partitionBy().orderBy((F.col("source_size") / F.col("w")).asc(), F.col("source").asc_nulls_last())
    before = F.coalesce(F.sum("source_size").over(by_room.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    after = F.sum("w").over(by_room.rowsBetween(0, Window.unboundedFollowing))
    total = F.sum("source_size").over(Window.partitionBy())
    rows = rows.select("source", "source_size", "w", F.row_number().over(by_room).alias("k"), (share[0] * total - share[1] * most * before).alias("left"), after.alias("w_after"))
    # Whole-number form of left * w / w_after <= most * size: the source keeps its share.
    keeps = F.col("left") * F.col("w") <= share[1] * most * F.col("source_size") * F.col("w_after")
    rows = rows.withColumn("open", F.min(F.when(keeps, F.struct("k", "left", "w_after"))).over(Window.partitionBy()))
    full = (most * F.col("source_size")).cast("double")
    part = (F.col("open.left") * F.col("w")).cast("double") / (share[1] * F.col("open.w_after"))
    return rows.select("source", "source_size", F.when(F.col("open").isNull() | (F.col("k") < F.col("open.k")), full).otherwise(part).alias("target"))


def thresholds(docs: DataFrame, budgets: DataFrame) -> DataFrame:
    """The threshold of each source: source, cut (take hashes of at most cut; -1: none).

    budgets: source, budget (double). Of the two prefixes in hash order that enclose the budget, the nearer one; a tie goes
    to the shorter. Each level sums the sizes of at most 4,096 buckets a source, of the one bucket that is still open.
    """
    spark = docs.sparkSession
    state = budgets.select("source", "budget", F.lit(0).cast("long").alias("prefix"), F.lit(0).cast("double").alias("before"))
    shift = HASH_BITS
    while shift > 0:
        shift -= LEVEL_BITS
        rows = docs.join(F.broadcast(state), docs["source"].eqNullSafe(state["source"])).where(F.shiftright("h", shift + LEVEL_BITS) == F.col("prefix"))
        sums = rows.groupBy(docs["source"], "budget", "before", F.shiftright("h", shift).alias("bucket")).agg(F.sum("size").alias("size"))
        running = F.col("before") + F.sum("size").over(Window.partitionBy("source").orderBy("bucket"))
        upto = sums.withColumn("upto", running)
        # The first bucket whose running sum passes the budget stays open.
        state = upto.where("upto > budget").groupBy("source", "budget").agg(F.min_by(F.struct("bucket", (F.col("upto") - F.col("size")).alias("before")), "bucket").alias("x")).select("source", "budget", F.col("x.bucket").alias("prefix"), F.col("x.before").alias("before"))
        state = stored(state, spark)
    at = docs.join(F.broadcast(state), docs["source"].eqNullSafe(state["source"])).where(F.col("h") == F.col("prefix")).groupBy(docs["source"], "budget", "prefix", "before").agg(F.sum("size").alias("size"))
    nearer = (F.col("before") + F.col("size") - F.col("budget")) < (F.col("budget") - F.col("before"))
    return at.select("source", F.when(nearer, F.col("prefix")).otherwise(F.col("prefix") - 1).alias("cut"))


def mix_sources(spark: SparkSession, docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), share: tuple[int, int] = (3, 2), most: int = 2, text: bool = False) -> DataFrame:
    """doc_id, source, size, source_size, target, copies, taken of every document; with ``text`` all columns of docs besides.

    The plan is one row a source. Sources are configuration: a broadcast of them is as large as their number.
    """
    rows = stored(sized(docs), spark)
    sizes = rows.groupBy("source").agg(F.coalesce(F.sum("size"), F.lit(0)).alias("source_size"))
    plan = stored(weigh(sizes, weights, share, most), spark)
    base = F.when(F.col("source_size") > 0, F.least(F.floor(F.col("target") / F.col("source_size")), F.lit(most))).otherwise(0).cast("int")
    plan = plan.withColumn("base", base).withColumn("budget", F.col("target") - F.col("base") * F.col("source_size"))
    cuts = thresholds(rows, plan.where("budget > 0").select("source", "budget"))
    known = plan.alias("p").join(cuts.alias("c"), F.col("p.source").eqNullSafe(F.col("c.source")), "left").select(F.col("p.source").alias("s"), "source_size", "target", "base", F.coalesce("cut", F.lit(-1)).alias("cut"))
    known = F.broadcast(stored(known, spark))
    taken = F.least(F.col("base") + (F.col("h") <= F.col("cut")).cast("int"), F.lit(most))
    wanted = sized(docs, *[c for c in docs.columns if c not in ("doc_id", "source", "size", "source_size", "target", "copies", "taken")]) if text else rows
    out = wanted.join(known, F.col("source").eqNullSafe(F.col("s"))).withColumn("copies", taken)
    return out.drop("s", "h", "base", "cut").withColumn("taken", F.col("copies") * F.col("size"))


SQL = r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
    ('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null')), 1, 15))::BIGINT AS h FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0 WHEN 1 THEN 2.0 ELSE 1.0 END::DOUBLE AS w FROM s),
r AS (SELECT *, row_number() OVER (ORDER BY source_size / w, source NULLS LAST) AS k FROM w),
f AS (SELECT *, (3 * sum(source_size) OVER () - 4 * coalesce(sum(source_size) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE AS twice_left,
    sum(w) OVER (ORDER BY k ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS w_after FROM r),
level AS (SELECT twice_left, w_after, k FROM f WHERE twice_left * w <= 4 * source_size * w_after ORDER BY k LIMIT 1),
t AS (SELECT f.source, f.source_size, CASE WHEN level.k IS NULL OR f.k < level.k THEN 2.0 * f.source_size ELSE level.twice_left * f.w / (2 * level.w_after) END::DOUBLE AS target FROM f LEFT JOIN level ON true),
b AS (SELECT *, CASE WHEN source_size = 0 THEN 0 ELSE least(floor(target / source_size), 2) END::BIGINT AS base FROM t),
c AS (SELECT d.doc_id, d.size, b.source_size, b.target, b.base, b.target - b.base * b.source_size AS budget,
    sum(d.size) OVER (PARTITION BY d.source ORDER BY d.h) AS upto, sum(d.size) OVER (PARTITION BY d.source, d.h) AS tied
    FROM d JOIN b ON d.source IS NOT DISTINCT FROM b.source)
SELECT doc_id, size, source_size, target,
    (least(2, base + CASE WHEN budget > 0 AND (upto <= budget OR (upto - tied <= budget AND upto - budget < budget - (upto - tied))) THEN 1 ELSE 0 END) * size)::BIGINT AS taken
FROM c
"""
