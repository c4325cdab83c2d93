"""Releases from a stream: micro-batches of events become records, records become steps, each step is paid for once."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType, TimestampNTZType

from dpset.operators.series import Series

EVENTS = StructType([StructField("event_id", LongType()), StructField("ts", TimestampNTZType()), StructField("user_id", LongType()), StructField("event_type", StringType()), StructField("props", StringType())])


def read_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A file stream over the events table (a file, or a folder of files)."""
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parq*")


def windowed(events: DataFrame, window: Column, late: str = "2 days") -> DataFrame:
    """Events by window and type under a watermark (tumbling, sliding or session windows)."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))


def drain(stream: DataFrame, spark: SparkSession, folder: str, mode: str = "complete") -> DataFrame:
    """Run a stream over what is there now, its result written under a shared folder: whole results replace each other, others add up."""
    out = f"{folder}/out"

    def keep(batch: DataFrame, batch_id: int) -> None:
        # A batch that is replayed overwrites its own part.
        batch.write.mode("overwrite").parquet(f"{out}/whole" if mode == "complete" else f"{out}/batch={batch_id}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").foreachBatch(keep).trigger(availableNow=True).start()
    query.awaitTermination()
    result = spark.read.schema(stream.schema).parquet(f"{out}/whole") if mode == "complete" else spark.read.parquet(out).drop("batch")
    return result


def by_files(spark: SparkSession, parts: list[DataFrame], folder: str) -> DataFrame:
    """A stream that gets one part after the other, a micro-batch each."""
    for i, part in enumerate(parts):
        part.coalesce(1).write.parquet(f"{folder}/in/part={i:04d}")
    return spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").parquet(f"{folder}/in")


def running_sums(counts: DataFrame) -> DataFrame:
    """A stream of counts (items, step, nc) as step, items, psum: each itemset's sum is kept in the stream's state."""

    def add(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        total = state.get[0] if state.exists else 0.0
        rows = pd.concat(list(frames)).sort_values("step")
        sums = total + rows["nc"].cumsum()
        state.update((float(sums.iloc[-1]),))
        yield pd.DataFrame({"step": rows["step"].astype("int32"), "items": key[0], "psum": sums})

    return counts.groupBy("items").applyInPandasWithState(add, "step int, items string, psum double", "total double", "append", "NoTimeout")


def closed_steps(records: DataFrame, step: Column, last_closed: int, late: str = "next_step") -> DataFrame:
    """Records with their step. A closed step is never opened again, since that would pay for it twice: a late record moves to the next step, or is dropped."""
    rows = records.withColumn("step", step)
    if late == "drop":
        return rows.where(F.col("step") > last_closed)
    return rows.withColumn("step", F.greatest("step", F.lit(last_closed + 1)))


def release_each(series: Series, to_sets: Callable[[DataFrame], DataFrame]) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: batch i is step i. A batch that is replayed finds its step done and changes nothing; one beyond the bound is refused."""

    def handle(batch: DataFrame, batch_id: int) -> None:
        series.apply(batch_id, to_sets(batch))

    return handle
