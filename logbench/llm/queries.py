"""Registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from logbench.llm import covertree, gif, mixing, packing, pii, quality, secrets, secrets_sql, simhash, toxicity, warc
from logbench.llm.common import table


def op1_warc_transactions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages"))


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(secrets.scan(table(spark, sf_dir, "documents")))


def op3_gif_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gif.media_digest(gif.store_texts(table(spark, sf_dir, "documents")))


def op4_simhash_bktree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.digest(table(spark, sf_dir, "documents"))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(packing.pieces(table(spark, sf_dir, "documents")))


def op7_pii_anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digest(table(spark, sf_dir, "documents"))


def op8_quality_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op10_cover_tree_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return covertree.near_duplicates(table(spark, sf_dir, "embeddings"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_warc_transactions, op2_secret_scan, op3_gif_media, op4_simhash_bktree, op5_toxicity, op6_best_fit_packing, op7_pii_anchors, op8_quality_crf, op9_source_mix, op10_cover_tree_pairs)}


def oracle_sql() -> dict[str, str]:
    return {"op1_warc_transactions": warc.oracle(), "op2_secret_scan": secrets_sql.oracle(), "op10_cover_tree_pairs": covertree.oracle()}
