"""The operators' queries over whole tables, and their DuckDB SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathtable.llm import byte_cnn, edit_counts, gif, mixing, packing, pii, quality, secrets, signature_join, suffix_tree
from pathtable.llm.common import table


def op1_pii_boosting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.pii_report(table(spark, sf_dir, "documents"))


def op2_suffix_tree_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_tree.lm_report(table(spark, sf_dir, "documents"))


def op3_edit_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edit_counts.edit_report(table(spark, sf_dir, "documents"))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_cnn.language_report(table(spark, sf_dir, "documents"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_report(spark, sf_dir)


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.secret_report(table(spark, sf_dir, "documents"))


def op7_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return signature_join.join_report(table(spark, sf_dir, "documents"))


def op8_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_report(table(spark, sf_dir, "documents"))


def op9_sequence_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packing_report(table(spark, sf_dir, "documents"))


def op10_gif_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gif.media_report(table(spark, sf_dir, "documents"))


def gif_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Timed frames with histograms; the pixels by their digest."""
    got = gif.text_frames(table(spark, sf_dir, "documents"))
    return got.withColumn("rgb_sha256", F.sha2("rgb", 256)).drop("rgb")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_pii_boosting": op1_pii_boosting,
    "op2_suffix_tree_scores": op2_suffix_tree_scores,
    "op3_edit_counts": op3_edit_counts,
    "op4_language_id": op4_language_id,
    "op5_quality_rules": op5_quality_rules,
    "op6_secret_scan": op6_secret_scan,
    "op7_ngram_jaccard": op7_ngram_jaccard,
    "op8_source_mixing": op8_source_mixing,
    "op9_sequence_packing": op9_sequence_packing,
    "op10_gif_media": op10_gif_media,
    "gif_frames": gif_frames,
}

ORACLE: dict[str, str] = {
    "op5_quality_rules": quality.oracle(),
    "op8_source_mixing": mixing.oracle(),
}
