"""Queries on streams: windows, late records, running sums as state, and releases from micro-batches."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset import oracles as O
from dpset.catalogue.common import SCARCE, digest, num, query, taxonomy, text, types
from dpset.catalogue.releases import _COUNTS, _STRICT
from dpset.config import ReleaseConfig
from dpset.operators import psum, series
from dpset.operators.storage import shared_dir
from dpset.sources import records as R
from dpset.sources.records import table
from dpset.streaming import steps


def _start() -> Column:
    return F.date_format(F.col("w.start"), "yyyy-MM-dd HH:mm:ss").alias("start")


def _windowed(name: str, window: Callable[[], Column], sql: str) -> None:
    @query(f"stream_{name}", sql)
    def stream(s: SparkSession, d: str) -> DataFrame:
        return steps.drain(steps.windowed(steps.read_events(s, d), window()), s, shared_dir(s)).select(_start(), "event_type", "n")


_windowed("tumbling", lambda: F.window("ts", "6 hours"), "SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2000-01-01'), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
_windowed("sliding", lambda: F.window("ts", "2 days", "1 day"), "SELECT strftime(date_trunc('day', ts) - INTERVAL (k) DAY, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, range(2) t(k) GROUP BY 1, 2")
_windowed("session", lambda: F.session_window("ts", "20 minutes"), """WITH e AS (SELECT event_type, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY event_type ORDER BY ts) + INTERVAL 20 MINUTE THEN 0 ELSE 1 END AS new FROM events),
g AS (SELECT *, sum(new) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM g GROUP BY event_type, k""")


@query("stream_late_policy", "SELECT k AS policy, greatest(15, day(ts)) AS step, count(*) AS n FROM events, (VALUES ('drop'), ('next_step')) t(k) WHERE k = 'next_step' OR day(ts) > 14 GROUP BY 1, 2")
def _late(s: SparkSession, d: str) -> DataFrame:
    """Records of steps that are closed: dropped, or moved to the next open step."""
    both = []
    for late in ("drop", "next_step"):
        rows = steps.closed_steps(steps.read_events(s, d).select("ts"), F.dayofmonth("ts").cast("long"), 14, late)
        both.append(steps.drain(rows.groupBy(F.lit(late).alias("policy"), "step").agg(F.count(F.lit(1)).alias("n")), s, shared_dir(s)))
    return both[0].unionByName(both[1])


@query("stream_daily_steps", "SELECT greatest(0, day(ts) - 13)::INTEGER AS step, count(*) AS n FROM events GROUP BY 1")
def _daily(s: SparkSession, d: str) -> DataFrame:
    counted = steps.read_events(s, d).select(F.greatest(F.lit(0), F.dayofmonth("ts") - 13).alias("step")).groupBy("step").agg(F.count(F.lit(1)).alias("n"))
    return steps.drain(counted, s, shared_dir(s))


@query("stream_psum_store", f"{_STRICT},{_COUNTS} SELECT step, items, round(sum(nc) OVER (PARTITION BY items ORDER BY step), 6) AS psum FROM n")
def _store(s: SparkSession, d: str) -> DataFrame:
    """Running sums kept by the stream: each step's counts are a micro-batch."""
    counts = psum.by_items(types(s, d, SCARCE).all_counts()).select(text().alias("items"), F.col("step").cast("int").alias("step"), "nc")
    folder = shared_dir(s)
    stream = steps.by_files(s, [counts.where(F.col("step") == i) for i in sorted(types(s, d, SCARCE).counts)], folder)
    return steps.drain(steps.running_sums(stream), s, folder, "append").select("step", "items", num("psum").alias("psum"))


#: Four micro-batches of user-days: the first 13 days, then what the next days bring.
_LAST_DAYS = (13, 18, 23, 31)
_STREAMED = ReleaseConfig(eps=2, updates=len(_LAST_DAYS) - 1)
_DAY = "day(right(rid, 10)::DATE)"
_STREAM_STEP = f"CASE WHEN {_DAY} <= 13 THEN 0 WHEN {_DAY} <= 18 THEN 1 WHEN {_DAY} <= 23 THEN 2 ELSE 3 END"


@query("stream_release", "WITH " + O.tree_series("userday_type", 5, 5, [2 / 4] * 4, step=_STREAM_STEP) + " SELECT step, s AS items, round(noisy, 6) AS noisy, copies FROM rel")
def _release(s: SparkSession, d: str) -> DataFrame:
    """A series fed by a stream of events: micro-batch i is step i."""
    events, day = table(s, d, "events"), F.dayofmonth("ts")
    parts = [events.where((day > low) & (day <= high)) for low, high in zip((0, *_LAST_DAYS), _LAST_DAYS, strict=False)]
    fed = series.Series(s, taxonomy(s, d, "userday_type", 5), _STREAMED)
    handle = steps.release_each(fed, lambda batch: R.daily_sets(batch).groupBy("items").agg(F.sum("cnt").alias("cnt")))
    folder = shared_dir(s)
    stream = steps.by_files(s, parts, folder)
    run = stream.writeStream.foreachBatch(handle).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    run.awaitTermination()
    return digest(fed.all_releases())
