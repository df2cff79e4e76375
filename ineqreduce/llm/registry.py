"""Queries and SQL of the document operators, by registered name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common, decontaminate, entropy, langid, lm, oracles, packing, quality, simhash, substring, toxicity, urls


def base_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What op4 counts before its learned rules."""
    counted = quality.statistics(common.documents(spark, sf_dir))
    return counted.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", quality.base_failed().alias("base_failed"))


def listed_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What op5 reads off the listed rules, before its templates; ``said`` is null where no rule fits."""
    listed = urls.with_rules(urls.parts(spark.read.parquet(f"{sf_dir}/pages.parquet")), urls.RULES)
    return listed.select("page_id", "host", "path", "rule", F.col("__said").alias("said"))


def unigram_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op6 without the model's score."""
    got = lm.op6_context_tree_scores(spark, sf_dir)
    return got.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", F.round("base_score", 4).alias("base_score"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_pack_best_fit": packing.op1_pack_best_fit,
    "op2_decontaminate": decontaminate.op2_decontaminate,
    "op3_substring_dedup": substring.op3_substring_dedup,
    "op4_quality_rules": quality.op4_quality_rules,
    "op5_url_templates": urls.op5_url_templates,
    "op6_context_tree_scores": lm.op6_context_tree_scores,
    "op7_toxicity": toxicity.op7_toxicity,
    "op8_token_files": entropy.op8_token_files,
    "op9_simhash_groups": simhash.op9_simhash_groups,
    "op10_language_id": langid.op10_language_id,
    "base_quality": base_quality,
    "listed_urls": listed_urls,
    "unigram_scores": unigram_scores,
}

#: SQL of whole contracts (op2, op3) and of the parts that SQL can express of op4, op5 and op6.
ORACLES: dict[str, str] = {
    "op2_decontaminate": oracles.DECONTAMINATE,
    "op3_substring_dedup": oracles.SUBSTRINGS,
    "base_quality": oracles.QUALITY_BASE,
    "listed_urls": oracles.LISTED_URLS,
    "unigram_scores": oracles.UNIGRAM,
}
