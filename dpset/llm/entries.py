"""Queries op1 to op10 and the pipeline: thin digests of the operators, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.llm import chat, decontam, jaccard, lines, mixing, quality, substring, suffix, toxicity, vafile
from dpset.llm.common import table

Query = Callable[[SparkSession, str], DataFrame]


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = substring.remove_repeats(spark, table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity_scores(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = chat.format_pairs(chat.neighbour_pairs(table(spark, sf_dir, "conversations")))
    return out.select("pair_id", "n_common", "prompt", "chosen", "rejected", chat.spans_text(F.col("chosen_spans")).alias("chosen_spans"), chat.spans_text(F.col("rejected_spans")).alias("rejected_spans"))


def op4_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = suffix.remove_repeats(spark, table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def op5_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.components(spark, table(spark, sf_dir, "documents"))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_scores(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = lines.remove_boilerplate(spark, table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return out.select("doc_id", "n_lines", "n_removed_lines", F.md5(F.coalesce("text", F.lit(""))).alias("kept_md5"))


def op8_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vafile.top_k(spark, table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op9_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixing.mix_sources(spark, table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "source_size", "target", "taken")


def op10_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contaminated(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def queries() -> dict[str, Query]:
    own = [op1_substring_dedup, op2_toxicity, op3_chat_formatting, op4_suffix_array_dedup, op5_ngram_jaccard, op6_quality, op7_line_dedup, op8_exact_top_k, op9_source_mixing, op10_benchmark_decontamination]
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    return {"op3_chat_formatting": chat.SQL, "op7_line_dedup": lines.SQL, "op8_exact_top_k": vafile.SQL, "op9_source_mixing": mixing.SQL}
