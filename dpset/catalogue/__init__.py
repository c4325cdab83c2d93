"""All queries of the engine by name, each with SQL where SQL can express it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from dpset.catalogue import answers, experiments, releases, streams, structure  # noqa: F401  (each registers its queries)
from dpset.catalogue.common import PRIVATE, QUERIES, SQL, UPDATES, Query, digest, query, run
from dpset.operators import relational

relational.register(query)


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """A private release of user-days after all updates."""
    return digest(run(spark, d, "userday_type", 5, PRIVATE).releases[UPDATES])
