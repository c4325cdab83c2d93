"""Where lineage ends: tables in the cluster's shared checkpoint folder."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """A new folder under the configured checkpoint folder. Only where driver and tasks are one process (tests) a temporary one stands in."""
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not base:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = tempfile.mkdtemp(prefix="dpset-")
        atexit.register(shutil.rmtree, base, ignore_errors=True)
        sc.setCheckpointDir(base)
    return f"{base.rstrip('/')}/dpset-{uuid.uuid4().hex}"


def kept(df: DataFrame) -> tuple[DataFrame, str]:
    """Write and read back: a re-executed task can never see another frontier, and a lost executor costs nothing. Also the folder, for removed()."""
    path = shared_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def stored(df: DataFrame) -> DataFrame:
    return kept(df)[0]


def file_system(spark: SparkSession, path: str):
    """The file system of a path, and the path, as the JVM knows them."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()), where


def exists(spark: SparkSession, path: str) -> bool:
    fs, where = file_system(spark, path)
    return fs.exists(where)


def removed(spark: SparkSession, path: str) -> None:
    """Delete a folder that nothing reads any more."""
    fs, where = file_system(spark, path)
    fs.delete(where, True)
