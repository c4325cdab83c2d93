"""Remove boilerplate lines by the number of distinct sites they occur on.

A HyperLogLog sketch of sites per line hash is merged by aggregation. Lines whose estimate is near the threshold get an
exact distinct count; the rest are decided by the sketch. Lines that occur fewer times than the threshold cannot have
that many sites and get no sketch. Of each boilerplate line the document with the smallest id keeps its copies.

Lines end at line feeds; blank lines are never removed and lines are compared as they are. A line's key is two 64-bit
hashes.

Defined results: a null text stays null and an empty one empty; a null site counts as one site; rows with a null id lose boilerplate lines
like any other; repeated rows of the smallest id keep the line in all of them; an empty table gives an empty result;
extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.llm.common import stored

LOG_K = 12
#: Relative band around the threshold in which the sketch does not decide: over five standard errors of 2**12 registers.
BAND = 0.10


def _hashes(line: Column) -> list[Column]:
    return [F.xxhash64(line).alias("h1"), F.xxhash64(F.lit("second"), line).alias("h2")]


def _lines(docs: DataFrame) -> DataFrame:
    """doc_id, site, h1, h2 of every line that isn't blank."""
    return docs.select("doc_id", "site", F.explode(F.split("text", "\n", -1)).alias("line")).where(F.trim("line") != "").select("doc_id", "site", *_hashes(F.col("line")))


def boilerplate(spark: SparkSession, docs: DataFrame, sites: int, log_k: int = LOG_K, band: float = BAND) -> DataFrame:
    """h1, h2, spread, exact (whether the spread was counted exactly), keeper (smallest doc_id) of each line on ``sites`` sites or more.

    docs: doc_id, text, site.
    """
    lines = _lines(docs)
    often = stored(lines.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("keeper")).where(F.col("n") >= sites), spark)
    # One row for each line and site: partial aggregation removes the copies of a hot line before the shuffle.
    seen = lines.join(often.select("h1", "h2"), ["h1", "h2"], "left_semi").groupBy("h1", "h2", "site").agg(F.count(F.lit(1)).alias("n"))
    seen = stored(seen, spark)
    site = F.coalesce(F.concat(F.lit("s"), F.col("site").cast("string")), F.lit("null"))
    rough = seen.groupBy("h1", "h2").agg(F.hll_sketch_estimate(F.hll_sketch_agg(site, F.lit(log_k))).alias("estimate"))
    clear = rough.where(F.col("estimate") > sites * (1 + band)).select("h1", "h2", F.col("estimate").alias("spread"), F.lit(False).alias("exact"))
    near = rough.where(F.col("estimate").between(sites * (1 - band), sites * (1 + band)))
    counted = seen.join(near.select("h1", "h2"), ["h1", "h2"], "left_semi").groupBy("h1", "h2").agg(F.countDistinct(site).alias("spread")).where(F.col("spread") >= sites)
    return clear.unionByName(counted.withColumn("exact", F.lit(True))).join(often.select("h1", "h2", "keeper"), ["h1", "h2"])


def remove_boilerplate(spark: SparkSession, docs: DataFrame, site: str = "source", sites: int = 10, **sketch) -> DataFrame:
    """All columns of docs, text without boilerplate lines, and n_lines, n_removed_lines."""
    rows = docs.select("doc_id", "text", F.col(site).alias("site"))
    found = stored(boilerplate(spark, rows, sites, **sketch), spark)
    hit = _lines(rows).select("doc_id", "h1", "h2").join(found.select("h1", "h2", "keeper"), ["h1", "h2"]).where(~F.col("doc_id").eqNullSafe(F.col("keeper")))
    # At most one entry for each line of the document.
    drop = hit.groupBy("doc_id").agg(F.collect_set(F.struct("h1", "h2")).alias("dropped_lines")).withColumnRenamed("doc_id", "dropped_id")
    joined = docs.join(drop, docs["doc_id"].eqNullSafe(drop["dropped_id"]), "left")
    lines = F.split("text", "\n", -1)
    kept = F.filter(lines, lambda x: (F.trim(x) == "") | ~F.array_contains(F.col("dropped_lines"), F.struct(*_hashes(x))))
    text = F.when(F.col("dropped_lines").isNull(), F.col("text")).otherwise(F.array_join(kept, "\n"))
    n = F.coalesce(F.size(lines), F.lit(0))
    left = F.when(F.col("dropped_lines").isNull(), n).otherwise(F.size(kept))
    out = {c: F.col(c) for c in docs.columns} | {"text": text}
    return joined.select(*[v.alias(k) for k, v in out.items()], F.when(F.col("text").isNull(), 0).otherwise(n).alias("n_lines"), F.when(F.col("text").isNull(), 0).otherwise(n - left).alias("n_removed_lines"))


SQL = """
WITH l AS (SELECT doc_id, source, unnest(string_split(text, chr(10))) AS line FROM documents),
b AS (SELECT line, min(doc_id) AS keeper FROM l WHERE trim(line) <> '' GROUP BY line HAVING count(DISTINCT coalesce('s' || source, 'null')) >= 10),
n AS (SELECT doc_id, text, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS at FROM documents),
k AS (SELECT n.doc_id, count(*) AS n_lines, count(b.line) FILTER (b.keeper <> n.doc_id) AS n_removed_lines,
    string_agg(n.line, chr(10) ORDER BY n.at) FILTER (b.line IS NULL OR b.keeper = n.doc_id) AS kept
    FROM n LEFT JOIN b ON n.line = b.line GROUP BY n.doc_id)
SELECT doc_id, n_lines::INTEGER AS n_lines, n_removed_lines::INTEGER AS n_removed_lines, md5(coalesce(kept, '')) AS kept_md5 FROM k
"""
