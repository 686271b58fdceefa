"""Accuracy and cost measures: aggregations over scored or segmented rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

GAMMAS = (1.0, 2.0, 4.0, 8.0, 16.0, 32.0, 64.0, 128.0, 256.0)


def ratio(num: Column | str, den: Column | str) -> Column:
    """num / den, 1 where nothing was asked for, to six places."""
    n, d = (F.col(x) if isinstance(x, str) else x for x in (num, den))
    return F.round(F.coalesce(n / F.nullif(d, F.lit(0)), F.lit(1.0)), 6)


def accuracy(pred: DataFrame, *by: str) -> DataFrame:
    """(by, n, right, accuracy) of rows with lang and true_lang: the share per fold, averaged over folds where there is one."""
    p = pred.withColumn("hit", F.coalesce((F.col("lang") == F.col("true_lang")).cast("int"), F.lit(0)))
    if "fold" not in pred.columns:
        return p.groupBy(*by).agg(F.count("*").alias("n"), F.sum("hit").alias("right"), F.round(F.avg("hit"), 6).alias("accuracy"))
    per = p.groupBy(*by, "fold").agg(F.count("*").alias("n"), F.sum("hit").alias("right"))
    return per.groupBy(*by).agg(F.sum("n").alias("n"), F.sum("right").alias("right"), F.round(F.avg(F.col("right") / F.col("n")), 6).alias("accuracy"))


def borders(segments: DataFrame, *keys: str) -> DataFrame:
    return segments.filter(F.col("start") > 0).select(*keys, F.col("start").alias("b"))


def gold_segments(cases: DataFrame) -> DataFrame:
    return cases.select("doc_id", "k", F.explode("gold").alias("g")).select("doc_id", "k", "g.*")


def _prf(d: DataFrame) -> DataFrame:
    d = d.withColumn("p", ratio("hits", "found")).withColumn("r", ratio("hits", "gold"))
    return d.withColumn("f", F.round(F.coalesce(2 * F.col("p") * F.col("r") / F.nullif(F.col("p") + F.col("r"), F.lit(0.0)), F.lit(0.0)), 6))


def matched(found: DataFrame, true: DataFrame, tolerance: int, *keys: str) -> DataFrame:
    """(keys, b, t): found and true borders at most `tolerance` apart, each other's nearest."""
    near = found.join(true.withColumnRenamed("b", "t"), [k for k in keys if k in true.columns]).withColumn("d", F.abs(F.col("b") - F.col("t"))).filter(F.col("d") <= tolerance)
    near = near.withColumn("x", F.row_number().over(W.partitionBy(*keys, "b").orderBy("d", "t"))).withColumn("y", F.row_number().over(W.partitionBy(*keys, "t").orderBy("d", "b")))
    return near.filter("x = 1 AND y = 1").select(*keys, "b", "t")


def overlaps(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    """Rows of a beside the intervals (start, end) of b that they meet, and the number of characters shared."""
    other = b.select(F.col(key).alias("__k"), F.col("start").alias("__s"), F.col("end").alias("__e"))
    met = a.join(other, (F.col(key) == F.col("__k")) & (F.col("start") < F.col("__e")) & (F.col("__s") < F.col("end")))
    return met.withColumn("shared", F.least("end", "__e") - F.greatest("start", "__s")).drop("__k", "__s", "__e")


def pr_borders(found: DataFrame, cases: DataFrame, *by: str, tolerance: int = 0, average: str = "micro") -> DataFrame:
    """(gamma, by, hits, found, gold, p, r, f): borders found and true, over all cases.

    by: columns of cases, such as k. With a tolerance a found and a true border count once, each other's nearest.
    average="macro" averages each case's precision and recall.
    """
    gammas = found.select("gamma").distinct()
    case = cases.select("doc_id", *by)
    f, g = borders(found, "doc_id", "gamma"), borders(gold_segments(cases), "doc_id")
    if tolerance:
        hits = matched(f, g, tolerance, "doc_id", "gamma").groupBy("doc_id", "gamma").agg(F.count("*").alias("hits"))
    else:
        hits = f.join(g, ["doc_id", "b"]).groupBy("doc_id", "gamma").agg(F.count("*").alias("hits"))
    nf = f.groupBy("doc_id", "gamma").agg(F.count("*").alias("found"))
    ng = g.groupBy("doc_id").agg(F.count("*").alias("gold"))
    z = F.lit(0)
    per = case.crossJoin(F.broadcast(gammas)).join(nf, ["doc_id", "gamma"], "left").join(ng, "doc_id", "left").join(hits, ["doc_id", "gamma"], "left").select("doc_id", "gamma", *by, *[F.coalesce(c, z).alias(c) for c in ("hits", "found", "gold")])
    return _averaged(per, by, average)


def _averaged(per: DataFrame, by: tuple[str, ...], average: str) -> DataFrame:
    if average == "macro":
        return per.withColumn("p", ratio("hits", "found")).withColumn("r", ratio("hits", "gold")).groupBy("gamma", *by).agg(F.round(F.avg("p"), 6).alias("p"), F.round(F.avg("r"), 6).alias("r"))
    return _prf(per.groupBy("gamma", *by).agg(*[F.sum(c).alias(c) for c in ("hits", "found", "gold")]))


def pr_langs(found: DataFrame, cases: DataFrame, *by: str, mode: str = "multiset", average: str = "micro") -> DataFrame:
    """The same for languages. mode: multiset, set, sequence (longest common subsequence) or char (characters whose language agrees)."""
    gammas = found.select("gamma").distinct()
    gold = gold_segments(cases)
    case = cases.select("doc_id", *by)
    every = case.crossJoin(F.broadcast(gammas))
    if mode == "char":
        a, b = found.alias("a"), gold.alias("b")
        share = a.join(b, F.expr("a.doc_id = b.doc_id AND a.lang = b.lang AND a.start < b.end AND b.start < a.end")).groupBy("a.doc_id", "gamma").agg(F.sum(F.expr("least(a.end, b.end) - greatest(a.start, b.start)")).alias("hits"))
        n = cases.select("doc_id", F.length("text").alias("found"), F.length("text").alias("gold"))
        per = every.join(share, ["doc_id", "gamma"], "left").join(n, "doc_id").select("doc_id", "gamma", *by, F.coalesce("hits", F.lit(0)).alias("hits"), "found", "gold")
        return _averaged(per, by, average)
    if mode == "sequence":
        seq = lambda d, *k: d.groupBy(*k).agg(F.transform(F.array_sort(F.collect_list(F.struct("start", "lang"))), lambda x: x["lang"]).alias("s"))
        both = every.join(seq(found, "doc_id", "gamma").withColumnRenamed("s", "f"), ["doc_id", "gamma"], "left").join(seq(gold, "doc_id").withColumnRenamed("s", "g"), "doc_id")
        f = F.coalesce("f", F.array().cast("array<string>"))
        # a row of the table for each language found, folded over
        zero = F.transform(F.sequence(F.lit(0), F.size("g")), lambda _: F.lit(0))

        def row(prev: Column, x: Column) -> Column:
            best = F.transform(F.sequence(F.lit(0), F.size("g")), lambda j: F.when(j == 0, 0).otherwise(F.greatest(F.element_at(prev, j + 1), F.when(F.element_at("g", j) == x, F.element_at(prev, j) + 1).otherwise(0))))
            return F.transform(best, lambda _, j: F.array_max(F.slice(best, F.lit(1), j + 1)))

        lcs = F.array_max(F.aggregate(f, zero, row))
        per = both.select("doc_id", "gamma", *by, lcs.alias("hits"), F.size(f).alias("found"), F.size("g").alias("gold"))
        return _averaged(per, by, average)
    one = (lambda d, *k: d.select(*k, "lang").distinct().withColumn("n", F.lit(1))) if mode == "set" else (lambda d, *k: d.groupBy(*k, "lang").agg(F.count("*").alias("n")))
    f = one(found, "doc_id", "gamma").withColumnRenamed("n", "nf")
    g = one(gold, "doc_id").withColumnRenamed("n", "ng").crossJoin(F.broadcast(gammas))
    x = f.join(g, ["doc_id", "gamma", "lang"], "full").select("doc_id", "gamma", F.coalesce("nf", F.lit(0)).alias("nf"), F.coalesce("ng", F.lit(0)).alias("ng"))
    per = x.groupBy("doc_id", "gamma").agg(F.sum(F.least("nf", "ng")).alias("hits"), F.sum("nf").alias("found"), F.sum("ng").alias("gold")).join(case, "doc_id")
    return _averaged(per, by, average)


def best_f(curve: DataFrame, *by: str) -> DataFrame:
    """(by, gamma, f): the highest F of a sweep; among equals the smallest gamma."""
    return curve.groupBy(*by).agg(F.max(F.struct("f", (-F.col("gamma")).alias("g"))).alias("m")).select(*by, (-F.col("m.g")).alias("gamma"), F.col("m.f").alias("f"))


def offset_cdf(found: DataFrame) -> DataFrame:
    """(displacement, n, share): the share of cases whose border lies at most so far to the right of the true one."""
    d = found.select((F.col("b") - F.col("border")).cast("int").alias("displacement"))
    n = d.groupBy("displacement").agg(F.count("*").alias("n"))
    run = F.sum("n").over(W.orderBy("displacement"))
    return n.withColumn("share", F.round(run / F.sum("n").over(W.partitionBy()), 6))


def offset_bias(found: DataFrame) -> DataFrame:
    """(n, mean, at_true, one_early, within_two)."""
    d = F.col("b") - F.col("border")
    return found.agg(F.count("*").alias("n"), F.round(F.avg(d), 6).alias("mean"), F.count_if(d == 0).alias("at_true"), F.count_if(d == -1).alias("one_early"), F.count_if(F.abs(d) <= 2).alias("within_two"))


def confusion(pred: DataFrame, langs: list[str]) -> DataFrame:
    """(true_lang, a column of counts for each language)."""
    return pred.groupBy("true_lang").pivot("lang", langs).agg(F.count("*")).na.fill(0)


def k_error(found: DataFrame, cases: DataFrame) -> DataFrame:
    """(gamma, k, n, mean_error, mean_abs_error): found less true numbers of segments."""
    n = found.groupBy("doc_id", "gamma").agg(F.count("*").alias("nf"))
    e = F.col("nf") - F.col("k")
    return n.join(cases.select("doc_id", "k"), "doc_id").groupBy("gamma", "k").agg(F.count("*").alias("n"), F.round(F.avg(e), 6).alias("mean_error"), F.round(F.avg(F.abs(e)), 6).alias("mean_abs_error"))


def per_language(found: DataFrame, cases: DataFrame) -> DataFrame:
    """(gamma, lang, hits, found, gold, p, r, f): characters, one language at a time."""
    gold = gold_segments(cases)
    size = F.sum(F.col("end") - F.col("start"))
    nf = found.groupBy("gamma", "lang").agg(size.alias("found"))
    ng = gold.groupBy("lang").agg(size.alias("gold")).crossJoin(F.broadcast(found.select("gamma").distinct()))
    a, b = found.alias("a"), gold.alias("b")
    hits = a.join(b, F.expr("a.doc_id = b.doc_id AND a.lang = b.lang AND a.start < b.end AND b.start < a.end")).groupBy("gamma", "a.lang").agg(F.sum(F.expr("least(a.end, b.end) - greatest(a.start, b.start)")).alias("hits"))
    d = ng.join(nf, ["gamma", "lang"], "full").join(hits, ["gamma", "lang"], "left").select("gamma", "lang", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("hits", "found", "gold")])
    return _prf(d)


def work(cases: DataFrame, n_langs: int, lookback: int) -> DataFrame:
    """(doc_id, n, naive, incremental, bounded, two_best): cells read and characters priced by the program without and with each saving, as brute.py counts them."""
    n = F.length("text").cast("long")
    sq = n_langs * n_langs
    return cases.select("doc_id", n.alias("n"), (n * (n + 1) * (n + 2) / 6 * sq).cast("long").alias("naive"), (n * (n + 1) / 2 * sq).cast("long").alias("incremental"), (n * lookback * sq).alias("bounded"), (2 * n * lookback * n_langs).alias("two_best"))
