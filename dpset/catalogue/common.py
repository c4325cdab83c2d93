"""The registry of queries, and what several of them share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions.taxonomy import Taxonomy
from dpset.operators import series
from dpset.operators.storage import stored
from dpset.sources import records as R

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

#: The series of the registered queries: bound on updates, all of which are run. At eps = 0.2 some nodes ripen late, so variants differ.
UPDATES = 5
PRIVATE = ReleaseConfig(eps=10, updates=UPDATES)
SCARCE = ReleaseConfig(eps=0.2, updates=UPDATES)
PRINTED = ReleaseConfig.printed(eps=0.2, updates=UPDATES)
EXACT = ReleaseConfig.exact(updates=UPDATES)


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def text(items: str | Column = "items") -> Column:
    return F.array_join((F.col(items) if isinstance(items, str) else items).cast("array<string>"), ",")


def num(c: str | Column, places: int = 6) -> Column:
    return F.round(F.col(c) if isinstance(c, str) else c, places)


_DONE: dict[tuple, object] = {}


def once(spark: SparkSession, *key, make: Callable[[], object]) -> object:
    """Series and batches are shared by the queries of one application."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _DONE:
        _DONE[full] = make()
    return _DONE[full]


def batches(spark: SparkSession, d: str, view: str, updates: int = UPDATES) -> DataFrame:
    return once(spark, d, view, "batches", updates, make=lambda: stored(R.batches(spark, d, view, updates)))


def all_sets(spark: SparkSession, d: str, view: str) -> DataFrame:
    """All records of a view, for releases without steps."""
    return once(spark, d, view, "all", make=lambda: stored(R.all_sets(spark, d, view)))


def taxonomy(spark: SparkSession, d: str, view: str, fan_out: int) -> Taxonomy:
    return once(spark, d, view, "taxonomy", fan_out, make=lambda: R.taxonomy_of(spark, d, view, fan_out))


def run(spark: SparkSession, d: str, view: str, fan_out: int, cfg: ReleaseConfig) -> series.Series:
    """A whole series: every allowed update, over batches that hold every record."""
    return once(spark, d, view, fan_out, cfg, make=lambda: series.run(spark, batches(spark, d, view, cfg.updates), taxonomy(spark, d, view, fan_out), cfg))


def types(spark: SparkSession, d: str, cfg: ReleaseConfig) -> series.Series:
    """The series that most queries look at: item types of orders, a taxonomy of two levels."""
    return run(spark, d, "basket_type", 3, cfg)


def digest(release: DataFrame) -> DataFrame:
    return release.select("step", text().alias("items"), num("noisy").alias("noisy"), "copies")
