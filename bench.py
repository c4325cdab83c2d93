"""Headline timings: one JSON line. BENCH_SF_DIR and BENCH_CPUS choose the data and the cores."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from dpset import catalogue as c
    from dpset.catalogue import common
    from dpset.config import ReleaseConfig
    from dpset.functions.budget import critical_c
    from dpset.operators import baselines, series, workloads

    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    more: dict[str, float] = {}

    def timed(name: str, f):
        start = time.time()
        out = f()
        if hasattr(out, "write"):
            out.write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - start, 3)
        return out

    spark.range(1000).selectExpr("sum(id)").collect()
    steps = 5
    for view, f in (("userday_type", 5), ("basket_type", 3)):
        data = timed(f"batches_{view}", lambda v=view: common.batches(spark, d, v))
        tax = common.taxonomy(spark, d, view, f)
        n = data.agg(F.sum("cnt")).first()[0]
        cfg = ReleaseConfig(eps=10, updates=steps)
        own = timed(f"incremental_{view}", lambda: series.run(spark, data, tax, cfg, steps))
        timed(f"refresh_{view}", lambda: baselines.full_refresh(spark, data, tax, cfg, "split", steps))
        timed(f"separate_{view}", lambda: baselines.separate_batches(spark, data, tax, cfg, "split", steps))
        more[f"records_per_second_{view}"] = round(n / took[f"incremental_{view}"], 1)
        more[f"nodes_{view}"] = own.nodes.count()
    # Whole series as one plan each, over many distinct sets: full refreshes take all sets again at every step.
    data, tax = common.batches(spark, d, "basket_brand"), common.taxonomy(spark, d, "basket_brand", 5)
    deep = ReleaseConfig(eps=10, updates=steps, c1=critical_c(5, steps + 1))
    for method in workloads.METHODS:
        timed(f"whole_{method}_basket_brand", lambda m=method: workloads.seconds(spark, m, data, tax, deep))
    timed("static_exact_brand", lambda: c.queries()["static_exact_brand"](spark, d))
    timed("static_exact_part", lambda: c.queries()["static_exact_part"](spark, d))
    timed("static_private_userday", lambda: c.queries()["static_private_userday"](spark, d))
    timed("count_superset", lambda: c.queries()["count_superset"](spark, d))
    timed("pair_support", lambda: c.queries()["pair_support"](spark, d))
    print(json.dumps({"metric": "release series, seconds in total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": d.rstrip("/").rsplit("sf", 1)[-1], **more}))
    spark.stop()


if __name__ == "__main__":
    main()
