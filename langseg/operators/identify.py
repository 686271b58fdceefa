"""Identification: the language under which a text's code is shortest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def pick(bits: DataFrame) -> DataFrame:
    """(doc_id, lang, mb): the shortest code; equal codes go to the language that comes first."""
    return bits.groupBy("doc_id").agg(F.min(F.struct("mb", "lang")).alias("m")).select("doc_id", "m.lang", "m.mb")


def ranked(bits: DataFrame, top_k: int = 3) -> DataFrame:
    """(doc_id, rank, lang, mb, margin_mb): the best languages, and what each costs beyond the one before."""
    w = W.partitionBy("doc_id").orderBy("mb", "lang")
    return bits.withColumn("rank", F.row_number().over(w)).withColumn("margin_mb", F.col("mb") - F.lag("mb").over(w)).filter(F.col("rank") <= top_k).select("doc_id", "rank", "lang", "mb", F.coalesce("margin_mb", F.lit(0)).alias("margin_mb"))


def prefix_bits(costs: DataFrame, cost: str, lengths: list[int]) -> DataFrame:
    """(doc_id, n, lang, mb): code lengths of all the prefixes asked for, from one running sum."""
    run = F.sum(cost).over(W.partitionBy("doc_id", "lang").orderBy("pos").rowsBetween(W.unboundedPreceding, 0))
    return costs.withColumn("mb", run).withColumn("n", F.col("pos") + 1).filter(F.col("n").isin(*lengths)).select("doc_id", "n", "lang", "mb")
