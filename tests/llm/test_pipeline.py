"""Each stage of the pipeline against what it must keep, on the smallest data."""

import corpus_pipeline as p
from dpset.llm import decontam, jaccard
from dpset.llm.common import table


def test_stages_on_the_smallest_data(spark, sf, tmp_path):
    docs = table(spark, sf, "documents")
    names = [n for n, _ in p.STAGES]
    assert names == ["toxicity", "line dedup", "n-gram Jaccard join", "benchmark decontamination", "mixing"]
    before = docs
    for k, (name, stage) in enumerate(p.STAGES):
        stage(spark, before, sf).write.parquet(f"{tmp_path}/{k}")
        after = spark.read.parquet(f"{tmp_path}/{k}")
        if k < 4:
            assert after.columns == p.COLUMNS
        if name == "line dedup":
            assert after.count() == before.count()
        if name == "n-gram Jaccard join":
            assert after.count() == jaccard.components(spark, before).select("component_id").distinct().count()
        if name == "benchmark decontamination":
            assert after.count() + decontam.contaminated(spark, before, table(spark, sf, "benchmark")).select("doc_id").distinct().count() == before.count()
        before = after
    assert 0 < before.count() <= docs.count() and before.where("copies < 1").count() == 0


def test_pipeline_runs_as_a_query(spark, sf):
    out = p.run(spark, sf)
    assert {"doc_id", "taken", "target"} <= set(out.columns) and out.count() > 0
