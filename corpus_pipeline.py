"""Training-data pipeline over `documents`: toxicity, line dedup, near dedup, mixing, packing.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame, which run()
writes as Parquet in the shared folder and reads again for the next one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from langseg.llm import buckets, mixing, simhash, templates, toxicity
from langseg.llm.common import stored, table


def without_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """docs that the toxicity classifier doesn't reject."""
    return toxicity.accepted(docs, table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "toxic"))


def without_recurring_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """docs without lines of templates that recur; texts of which nothing is left go."""
    r = templates.without_recurring_lines(docs)
    r = r.filter((F.col("n_dropped") == 0) | F.col("text").rlike(r"[^\x20\x09-\x0D]"))
    return r.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One text of each group of near copies: that with the smallest id."""
    return simhash.one_of_each_group(docs)


def mixed_to_weights(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The words that the mix takes of each text, a row for each pass."""
    return mixing.mixed(docs)


def packed_batches(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the mix in batches of optimal length buckets."""
    return buckets.packed(docs, with_text=True)


STAGES = [
    ("toxicity", without_toxic),
    ("line_dedup", without_recurring_lines),
    ("near_dedup", one_of_near_copies),
    ("mixing", mixed_to_weights),
    ("packing", packed_batches),
]
#: SQL can't express the classifier of the first stage.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole documents table."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
