import os
import sys

import pandas as pd
import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "6g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def duck(sf):
    import duckdb

    con = duckdb.connect()
    con.sql("SET TimeZone='UTC'")
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.fixture(scope="session")
def same(spark, duck, sf):
    """Hold a query against its SQL on the smallest data."""

    def plain(v):
        v = v.item() if hasattr(v, "item") else v
        return None if pd.isna(v) else v

    def check(df, sql):
        cols = sorted(df.columns)
        want = duck.sql(sql)
        assert sorted(want.columns) == cols
        rows = lambda f: sorted([[plain(v) for v in r] for r in f[cols].astype(object).values.tolist()], key=str)
        assert rows(df.toPandas()) == rows(want.df())

    return check
