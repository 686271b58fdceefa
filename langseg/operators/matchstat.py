"""Matching statistics as relations.

The match length at a position is one more than the longest prefix of what
follows that occurs in the sample; matches are looked for up to `MAX_MATCH`
characters, more than matches between folds have (lines that share a run of 30 are
dropped, so a longer match would have to run over the ends of lines); the kernel follows matches of any length. A prefix of a string that occurs occurs as well, so the longest is the
largest that a semi-join finds. At a segment's end the match stops: with the
sentinel rule, length = min(occurring, remaining) + 1.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from langseg.operators.ppm import blocks

MAX_MATCH = 64


def grams(df: DataFrame, *keep: str, longest: int = MAX_MATCH) -> DataFrame:
    """(keep, pos, k, g): the substrings of one to `longest` characters from every place."""
    p = blocks(df, *keep, after=longest)
    o = p.select(*keep, "first", "piece", "j", F.explode(F.sequence(F.lit(1), F.least(F.lit(longest), F.length("piece") - F.col("j") + 1))).alias("k"))
    return o.select(*keep, (F.col("first") + F.col("j") - 1).alias("pos"), "k", F.substring(F.col("piece"), F.col("j"), F.col("k")).alias("g"))


def gram_table(train: DataFrame, longest: int = MAX_MATCH) -> DataFrame:
    """(lang, fold, g): what occurs in each sample."""
    return grams(train, "lang", "fold", longest=longest).select("lang", "fold", "g").distinct()


def lengths(texts: DataFrame, train: DataFrame, longest: int = MAX_MATCH) -> DataFrame:
    """(doc_id, fold, pos, lang, occ): the longest prefix from each place that occurs in a sample, 0 for none.

    texts: doc_id, fold, text, and lang where a text is to be matched with one
    language only. Samples are kilobytes: they are broadcast, and halving steps
    ask them for prefixes, so no n-grams are exploded.
    """
    keys = ["fold", "lang"] if "lang" in texts.columns else ["fold"]
    y = train.select("lang", "fold", F.col("text").alias("y"))
    p = blocks(texts, "doc_id", *keys, after=longest)
    p = p.select("doc_id", *keys, (F.col("first") + F.col("j") - 1).alias("pos"), F.substring(F.col("piece"), F.col("j"), F.lit(longest)).alias("rest"))
    steps = [1 << i for i in reversed(range((longest - 1).bit_length()))] + [1]
    n = F.length("rest")
    occ = F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), lambda a, s: F.when((n >= a + s) & F.contains(F.col("y"), F.substring(F.col("rest"), F.lit(1), a + s)), a + s).otherwise(a))
    return p.join(F.broadcast(y), keys).select("doc_id", "fold", "pos", "lang", occ.alias("occ"))


def lengths_by_join(texts: DataFrame, table: DataFrame, langs: DataFrame, longest: int = MAX_MATCH) -> DataFrame:
    """The same from gram_table(), by joins alone: for samples that are too large to broadcast."""
    asked = grams(texts, "doc_id", "fold", longest=longest)
    occ = asked.join(table, ["fold", "g"]).groupBy("doc_id", "pos", "lang").agg(F.max("k").alias("occ"))
    places = texts.filter(F.length("text") >= 1).select("doc_id", "fold", F.explode(F.sequence(F.lit(0), F.length("text") - 1)).alias("pos")).crossJoin(F.broadcast(langs.select("lang")))
    return places.join(occ, ["doc_id", "pos", "lang"], "left").select("doc_id", "fold", "pos", "lang", F.coalesce("occ", F.lit(0)).alias("occ"))


def length(occ: Column, remaining: Column, tail: str = "sentinel") -> Column:
    if tail == "clip":
        return F.greatest(F.lit(1), F.least(occ + 1, remaining))
    return F.least(occ, remaining) + 1


def char_costs(lengths_: DataFrame, train: DataFrame) -> DataFrame:
    """(doc_id, pos, lang, occ, y, mb): the additive form, log of the sample's size over the match length."""
    sizes = train.select("lang", "fold", F.length("text").alias("y"))
    return lengths_.join(F.broadcast(sizes), ["lang", "fold"]).select("doc_id", "pos", "lang", "occ", "y", F.round(F.lit(1e6) * F.log2("y") / (F.col("occ") + 1)).cast("long").alias("mb"))


def code_length(costs: DataFrame) -> DataFrame:
    return costs.groupBy("doc_id", "lang").agg(F.sum("mb").alias("mb"))


def ratio_length(costs: DataFrame) -> DataFrame:
    """(doc_id, lang, mb) under the form that isn't additive: log of the size over the mean length, for each character."""
    return costs.groupBy("doc_id", "lang").agg(F.round(F.lit(1e6) * F.log2(F.first("y")) / F.avg(F.col("occ") + 1) * F.count("*")).cast("long").alias("mb"))


def self_entropy(texts: DataFrame, longest: int = MAX_MATCH) -> DataFrame:
    """(doc_id, bits): a growing text's own entropy per character, from the match of each place with what stands before it."""
    g = grams(texts, "doc_id", longest=longest)
    first = F.min(F.col("pos") + F.col("k")).over(W.partitionBy("doc_id", "g"))  # where the first occurrence ends
    seen = g.withColumn("first", first).filter("first <= pos").groupBy("doc_id", "pos").agg(F.max("k").alias("occ"))
    places = texts.filter(F.length("text") >= 2).select("doc_id", F.explode(F.sequence(F.lit(1), F.length("text") - 1)).alias("pos"))
    lens = places.join(seen, ["doc_id", "pos"], "left").select("doc_id", "pos", (F.coalesce("occ", F.lit(0)) + 1).alias("len"))
    return lens.groupBy("doc_id").agg(F.round(F.log2(F.max("pos")) / F.avg("len"), 6).alias("bits"))
