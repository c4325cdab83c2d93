"""Functions and views for users of SQL, registered in a session."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from dpset.functions.taxonomy import LEVEL, Taxonomy


def register(spark: SparkSession, tax: Taxonomy) -> None:
    """dp_laplace(key, scale), contains_all(items, q) and, for the given taxonomy, cut_internal(cut)."""
    u = f"((CAST(conv(substr(md5(k), 1, 13), 16, 10) AS BIGINT) + 0.5D) / {float(1 << 52)!r}D)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION dp_laplace(k STRING, scale DOUBLE) RETURNS DOUBLE RETURN -scale * signum({u} - 0.5D) * ln(1 - 2 * abs({u} - 0.5D))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION contains_all(items ARRAY<INT>, q ARRAY<INT>) RETURNS BOOLEAN RETURN size(array_except(q, items)) = 0")
    f, ordinal, level = tax.fan_out, f"(c & {LEVEL - 1})", "shiftright(c, 40)"
    cases = []
    for k in range(1, tax.height + 1):
        end = f"least({tax.n}, ({ordinal} + 1) * {f**k})"
        cases.append(f"WHEN {level} = {k} THEN " + " + ".join(f"(({end} + {f**j - 1}) div {f**j} - {ordinal} * {f ** (k - j)})" for j in range(1, k + 1)))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION cut_internal(cut ARRAY<BIGINT>) RETURNS BIGINT RETURN aggregate(cut, 0L, (acc, c) -> acc + CASE {' '.join(cases)} ELSE 0L END)")


def views(series) -> None:
    """Temporary views release_steps (step, items, noisy, copies) and psums (step, items, psum) of a series."""
    from dpset.operators import psum

    series.all_releases().createOrReplaceTempView("release_steps")
    psum.prefix(psum.by_items(series.all_counts()), "items").createOrReplaceTempView("psums")


def release_step(spark: SparkSession, step: int) -> DataFrame:
    return spark.sql("SELECT * FROM release_steps WHERE step = :step", args={"step": step})


def psum_range(spark: SparkSession, m: int, n: int) -> DataFrame:
    """items, psum: noisy sums of steps m to n, both included, from the view of running sums."""
    return spark.sql(
        """SELECT items, coalesce(max_by(psum, step) FILTER (WHERE step <= :n), 0D) - coalesce(max_by(psum, step) FILTER (WHERE step < :m), 0D) AS psum
        FROM psums WHERE step <= :n GROUP BY items""",
        args={"m": m, "n": n},
    )
