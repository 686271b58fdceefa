"""The queries of the training-data operators, each over its whole table, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from langseg.llm import buckets, chunkstore, disclosure, interleaved, mixing, nbsvm, outliers, simhash, templates, toxicity
from langseg.llm.common import table


def op1_simhash_pivots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"))


def op2_interleaved_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return interleaved.documents_with_media(table(spark, sf_dir, "documents", "doc_id", "text"))


def op3_robust_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return outliers.judged(table(spark, sf_dir, "documents", "doc_id", "text", "lang", "source"))


def op4_disclosure(spark: SparkSession, sf_dir: str) -> DataFrame:
    return disclosure.disclosures(table(spark, sf_dir, "documents", "doc_id", "text"))


def op5_template_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return templates.digest(table(spark, sf_dir, "documents", "doc_id", "text"))


def op6_recurrent_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.judged(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "toxic"))


def op7_block_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.taken(table(spark, sf_dir, "documents", "doc_id", "text", "source"))


def op8_chunk_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chunkstore.measured(table(spark, sf_dir, "documents", "doc_id", "text"))


def op9_length_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return buckets.packed(table(spark, sf_dir, "documents", "doc_id", "text"))


def op10_nbsvm_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nbsvm.judged(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "quality"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_simhash_pivots, op2_interleaved_media, op3_robust_outliers, op4_disclosure, op5_template_lines,
        op6_recurrent_toxicity, op7_block_mix, op8_chunk_store, op9_length_buckets, op10_nbsvm_quality,
    )
}
SQL: dict[str, str] = {"op5_template_lines": templates.SQL}
