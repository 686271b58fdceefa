"""The best single border of a text in closed form: windows only, no recursion.

For every border the text before it costs a prefix sum; what follows starts anew
under its own language, so its first characters (prediction) or the last ones
before the border (matching) are priced again. Of each side the two best languages
are enough, because the sides' languages must differ.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def sides_ppm(costs: DataFrame, max_context: int = 5) -> DataFrame:
    """(doc_id, b, lang, pre, suf) for borders 1 to N - 1."""
    w = W.partitionBy("doc_id", "lang").orderBy("pos")
    m = max_context
    before = F.sum(f"c{m}").over(w.rowsBetween(W.unboundedPreceding, -1))
    after = F.coalesce(F.sum(f"c{m}").over(w.rowsBetween(m, W.unboundedFollowing)), F.lit(0))
    anew = sum((F.coalesce(F.lead(f"c{a}", a).over(w), F.lit(0)) for a in range(1, m)), F.col("c0"))
    return costs.withColumn("pre", before).withColumn("suf", after + anew).filter("pos >= 1").select("doc_id", F.col("pos").alias("b"), "lang", "pre", "suf")


def sides_mms(costs: DataFrame) -> DataFrame:
    """The same for matching statistics: matches before the border stop at it; costs has occ cut at the text's end by nature.

    The prefix sum holds for all characters whose match ends before the border; for the others, occ - 1 borders each,
    what the shorter match costs more is added.
    """
    w = W.partitionBy("doc_id", "lang").orderBy("pos")
    pre = F.sum("mb").over(w.rowsBetween(W.unboundedPreceding, -1))
    suf = F.sum("mb").over(w.rowsBetween(0, W.unboundedFollowing))
    cut_off = costs.filter("occ > 1").withColumn("d", F.explode(F.sequence(F.lit(1), F.col("occ") - 1)))
    more = F.round(F.lit(1e6) * F.log2("y") / (F.col("d") + 1)).cast("long") - F.col("mb")
    more = cut_off.groupBy("doc_id", "lang", (F.col("pos") + F.col("d")).alias("pos")).agg(F.sum(more).alias("more"))
    sides = costs.withColumn("pre", pre).withColumn("suf", suf).filter("pos >= 1").join(more, ["doc_id", "lang", "pos"], "left")
    return sides.select("doc_id", F.col("pos").alias("b"), "lang", (F.col("pre") + F.coalesce("more", F.lit(0))).alias("pre"), "suf")


def best_border(sides: DataFrame) -> DataFrame:
    """(doc_id, b, lang_a, lang_b, mb): least bits, then the first border, then the first languages."""
    two = lambda c: F.slice(F.array_sort(F.collect_list(F.struct(F.col(c).alias("mb"), "lang"))), 1, 2)
    at = sides.groupBy("doc_id", "b").agg(two("pre").alias("l"), two("suf").alias("r"))
    pairs = at.select("doc_id", "b", F.explode("l").alias("l"), "r").select("doc_id", "b", "l", F.explode("r").alias("r")).filter("l.lang <> r.lang")
    best = pairs.groupBy("doc_id").agg(F.min(F.struct((F.col("l.mb") + F.col("r.mb")).alias("mb"), "b", F.col("l.lang").alias("lang_a"), F.col("r.lang").alias("lang_b"))).alias("m"))
    return best.select("doc_id", F.col("m.b").cast("int").alias("b"), "m.lang_a", "m.lang_b", "m.mb")
