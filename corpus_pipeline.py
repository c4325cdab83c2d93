"""Corpus cleaning in five stages over ``documents``: each stage works on all that the stage before it kept.

toxicity (rejected documents go), line dedup (cross-site boilerplate lines go; documents stay), n-gram Jaccard join (one
document of each group stays), benchmark decontamination (documents that hold a benchmark item go), mixing sources to
target weights (documents that the mix doesn't take go; the others say how often it takes them).

Every stage takes and returns whole documents: doc_id, text, lang, source, n_chars; the last one adds size, source_size, target,
copies and taken. Null and empty texts are clean, hold no line, are similar to nothing and have size 0, which the mix takes
as often as its hash says; rows with a null id pass the stages that name documents by id; repeated rows are judged alike and stay;
an empty table gives an empty result; other columns than the five are left behind.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.llm import decontam, jaccard, lines, mixing, toxicity
from dpset.llm.common import shared_dir, table
from dpset.operators.storage import removed

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.scored_rows(docs.select(*COLUMNS), model).where("score < 0.5").select(*COLUMNS)


def drop_boilerplate_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return lines.remove_boilerplate(spark, docs.select(*COLUMNS)).select("doc_id", "text", "lang", "source", F.coalesce(F.length("text"), F.lit(0)).cast("long").alias("n_chars"))


def keep_one_of_similar(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    groups = jaccard.components(spark, docs).select(F.col("doc_id").alias("member"), "component_id")
    drop = groups.where(F.col("member") != F.col("component_id")).select("member")
    return docs.select(*COLUMNS).join(drop, docs["doc_id"] == drop["member"], "left_anti")


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    found = decontam.contaminated(spark, docs, table(spark, sf_dir, "benchmark")).select(F.col("doc_id").alias("found")).distinct()
    return docs.select(*COLUMNS).join(found, docs["doc_id"] == found["found"], "left_anti")


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix_sources(spark, docs.select(*COLUMNS), text=True).where("copies > 0").select(*COLUMNS, "size", "source_size", "target", "copies", "taken")


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_boilerplate_lines),
    ("n-gram Jaccard join", keep_one_of_similar),
    ("benchmark decontamination", drop_contaminated),
    ("mixing", mix),
]

#: Scores and fingerprints have no SQL; the tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    base = shared_dir(spark)
    for k, (_, stage) in enumerate(STAGES[:-1]):
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{k}")
        docs = spark.read.parquet(f"{base}/{k}")
        if k:
            removed(spark, f"{base}/{k - 1}")  # the next stage reads this one's output only
    return STAGES[-1][1](spark, docs, sf_dir)
