"""What the methods are compared with."""

from __future__ import annotations

import zlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from langseg.operators import matchstat, ppm


def kl_ngram(texts: DataFrame, train: DataFrame, order: int = 2) -> DataFrame:
    """(doc_id, lang, mb): relative entropy of a text's n-gram distribution to each language's smoothed one, times its n-grams."""
    grams = lambda d, *k: matchstat.grams(d, *k, longest=order).filter(F.col("k") == order)
    model = grams(train, "lang").groupBy("lang", "g").agg(F.count("*").alias("n"))
    per = model.groupBy("lang").agg(F.sum("n").alias("total"))
    vocab = model.agg(F.count_distinct("g").alias("v"))
    own = grams(texts, "doc_id").groupBy("doc_id", "g").agg(F.count("*").alias("c"))
    size = own.groupBy("doc_id").agg(F.sum("c").alias("size"))
    x = own.join(size, "doc_id").crossJoin(F.broadcast(per)).crossJoin(F.broadcast(vocab)).join(model, ["lang", "g"], "left")
    q = (F.coalesce("n", F.lit(0)) + 0.5) / (F.col("total") + 0.5 * F.col("v"))
    return x.select("doc_id", "lang", F.round(1e6 * F.col("c") * (F.log2(F.col("c") / F.col("size")) - F.log2(q))).cast("long").alias("mb")).groupBy("doc_id", "lang").agg(F.sum("mb").alias("mb"))


def rank_profile(texts: DataFrame, train: DataFrame, k: int = 300) -> DataFrame:
    """(doc_id, lang, mb): summed differences of ranks between profiles of the k most frequent n-grams (one to three characters); k for one that is missing."""
    def profile(d: DataFrame, key: str, rank: str) -> DataFrame:
        n = matchstat.grams(d, key, longest=3).groupBy(key, "g").agg(F.count("*").alias("n"))
        return n.withColumn(rank, F.row_number().over(W.partitionBy(key).orderBy(F.desc("n"), "g"))).filter(F.col(rank) <= k).select(key, "g", rank)

    langs = train.select("lang").distinct()
    x = profile(texts, "doc_id", "r").crossJoin(F.broadcast(langs)).join(profile(train, "lang", "q"), ["lang", "g"], "left")
    return x.groupBy("doc_id", "lang").agg(F.sum(F.coalesce(F.abs(F.col("r") - F.col("q")), F.lit(k))).alias("mb"))


def words(texts: DataFrame, *keep: str) -> DataFrame:
    return texts.select(*keep, F.explode(F.split("text", "[ \n]+")).alias("w")).filter("w <> ''")


def stopword_vote(texts: DataFrame, train: DataFrame, top: int = 50, longest: int = 4) -> DataFrame:
    """(doc_id, lang, mb): minus the number of words that are among a language's frequent short ones."""
    n = words(train, "lang").filter(F.length("w") <= longest).groupBy("lang", "w").agg(F.count("*").alias("n"))
    stop = n.withColumn("r", F.row_number().over(W.partitionBy("lang").orderBy(F.desc("n"), "w"))).filter(F.col("r") <= top).select("lang", "w")
    votes = words(texts, "doc_id").join(F.broadcast(stop), "w").groupBy("doc_id", "lang").agg(F.count("*").alias("v"))
    return texts.select("doc_id").crossJoin(train.select("lang").distinct()).join(votes, ["doc_id", "lang"], "left").select("doc_id", "lang", (-F.coalesce("v", F.lit(0))).alias("mb"))


def windows(texts: DataFrame, width: int = 40) -> DataFrame:
    """(doc_id, owner, fold, start, text): fixed windows as texts of their own."""
    w = texts.select(F.col("doc_id").alias("owner"), "fold", "text", F.explode(F.sequence(F.lit(0), F.floor((F.length("text") - 1) / width).cast("int"))).alias("i"))
    return w.select(F.struct("owner", "i").alias("doc_id"), "owner", "fold", (F.col("i") * width).cast("int").alias("start"), F.substring(F.col("text"), F.col("i") * width + 1, F.lit(width)).alias("text"))


def by_line(texts: DataFrame, text: str = "text") -> DataFrame:
    """(doc_id, start, end, text): lines with their places."""
    l = texts.select("doc_id", F.posexplode(F.split(text, "\n")).alias("at", "line"))
    w = W.partitionBy("doc_id").orderBy("at").rowsBetween(W.unboundedPreceding, -1)
    l = l.withColumn("start", F.coalesce(F.sum(F.length("line") + 1).over(w), F.lit(0)).cast("int"))
    return l.select("doc_id", "at", "start", (F.col("start") + F.length("line")).alias("end"), F.col("line").alias("text"))


def block_similarity(texts: DataFrame, block: int = 40, step: int = 10) -> DataFrame:
    """(doc_id, b, sim, is_border): cosine of the character pairs in the blocks on both sides of every step; borders are local minima below the text's mean."""
    b = texts.select("doc_id", "text", F.explode(F.sequence(F.lit(block), F.length("text") - block, F.lit(step))).alias("b")).filter(F.length("text") >= 2 * block)
    sides = b.select("doc_id", "b", F.explode(F.array(F.struct(F.lit(0).alias("side"), F.substring(F.col("text"), F.col("b") - block + 1, F.lit(block)).alias("text")), F.struct(F.lit(1).alias("side"), F.substring(F.col("text"), F.col("b") + 1, F.lit(block)).alias("text")))).alias("s")).select("doc_id", "b", "s.side", "s.text")
    n = matchstat.grams(sides, "doc_id", "b", "side", longest=2).filter("k = 2").groupBy("doc_id", "b", "g").agg(F.count_if(F.col("side") == 0).alias("x"), F.count_if(F.col("side") == 1).alias("y"))
    sim = n.groupBy("doc_id", "b").agg(F.sum(F.col("x") * F.col("y")).alias("xy"), F.sum(F.col("x") * F.col("x")).alias("xx"), F.sum(F.col("y") * F.col("y")).alias("yy"))
    sim = sim.select("doc_id", "b", F.round(F.col("xy") / F.sqrt(F.col("xx") * F.col("yy").cast("double")), 6).alias("sim"))
    w = W.partitionBy("doc_id").orderBy("b")
    # sums of whole micro-units keep the mean free of order
    low = F.col("sim") < F.sum(F.round(F.col("sim") * 1e6).cast("long")).over(W.partitionBy("doc_id")) / 1e6 / F.count("*").over(W.partitionBy("doc_id"))
    least = (F.col("sim") < F.coalesce(F.lag("sim").over(w), F.lit(2.0))) & (F.col("sim") <= F.coalesce(F.lead("sim").over(w), F.lit(2.0)))
    return sim.withColumn("is_border", low & least)


def border_ngram(learn: DataFrame, texts: DataFrame, reach: int = 2) -> DataFrame:
    """(doc_id, b, score_mb): the place with the highest log odds of a border in its surrounding characters, learned from texts with known borders.

    learn: doc_id, text, border. The left `reach` characters and the right ones count as two features.
    """
    def places(d: DataFrame, *keep: str) -> DataFrame:
        p = d.select("doc_id", *keep, "text", F.explode(F.sequence(F.lit(reach), F.length("text") - reach)).alias("b"))
        return p.select("doc_id", *keep, "b", F.substring(F.col("text"), F.col("b") - reach + 1, F.lit(reach)).alias("l"), F.substring(F.col("text"), F.col("b") + 1, F.lit(reach)).alias("r"))

    n = places(learn, "border").withColumn("y", (F.col("b") == F.col("border")).cast("int"))
    odds = lambda c: n.groupBy(c).agg(F.sum("y").alias("y"), F.count("*").alias("n")).select(c, F.round(1e6 * F.log2((F.col("y") + 0.5) / (F.col("n") - F.col("y") + 0.5))).cast("long").alias(f"o{c}"))
    unseen = F.lit(0).cast("long")
    x = places(texts).join(odds("l"), "l", "left").join(odds("r"), "r", "left").withColumn("score", F.coalesce("ol", unseen) + F.coalesce("or", unseen))
    seen = x.filter(F.col("ol").isNotNull() & F.col("or").isNotNull())
    return seen.groupBy("doc_id").agg(F.max(F.struct("score", (-F.col("b")).alias("m"))).alias("m")).select("doc_id", (-F.col("m.m")).alias("b"), F.col("m.score").alias("score_mb"))


def word_contrast(texts: DataFrame, bits: DataFrame, least_mb: int = 6_000_000) -> DataFrame:
    """(doc_id, start, end, lang): runs of words that another language than the text's own codes shorter by least_mb or more.

    texts: doc_id, text; bits: (owner, at, start, end, lang, mb), the code length of each word in each language.
    """
    total = bits.groupBy("owner", "lang").agg(F.sum("mb").alias("mb"))
    main = total.groupBy("owner").agg(F.min(F.struct("mb", "lang")).alias("m")).select(F.col("owner").alias("o"), F.col("m.lang").alias("main"))
    w = bits.groupBy("owner", "at", "start", "end").agg(F.min(F.struct("mb", "lang")).alias("m"), F.map_from_entries(F.collect_list(F.struct("lang", "mb"))).alias("all"))
    w = w.join(main, F.col("owner") == F.col("o"))
    w = w.select("owner", "at", "start", "end", F.when(F.element_at("all", F.col("main")) - F.col("m.mb") >= least_mb, F.col("m.lang")).otherwise(F.col("main")).alias("lang"), "main")
    by = W.partitionBy("owner").orderBy("at")
    runs = w.withColumn("new", F.coalesce((F.lag("lang").over(by) != F.col("lang")).cast("int"), F.lit(1))).withColumn("run", F.sum("new").over(by))
    return runs.groupBy("owner", "run", "lang", "main").agg(F.min("start").alias("start"), F.max("end").alias("end")).filter("lang <> main").select(F.col("owner").alias("doc_id"), "start", "end", "lang")


def word_texts(texts: DataFrame) -> DataFrame:
    """(doc_id, owner, fold, at, start, end, text): words as texts of their own."""
    parts = texts.select(F.col("doc_id").alias("owner"), "fold", F.posexplode(F.split("text", "[ \n]")).alias("at", "w"))
    before = W.partitionBy("owner").orderBy("at").rowsBetween(W.unboundedPreceding, -1)
    p = parts.withColumn("start", F.coalesce(F.sum(F.length("w") + 1).over(before), F.lit(0)).cast("int")).filter("w <> ''")
    return p.select(F.struct("owner", "at").alias("doc_id"), "owner", "fold", "at", "start", (F.col("start") + F.length("w")).alias("end"), F.col("w").alias("text"))


def compressed(texts: DataFrame, samples: dict[str, str], form: str = "delta") -> DataFrame:
    """(doc_id, lang, mb): by a general compressor. delta: bytes that the text adds after a sample; ncd: normalised compression distance."""
    shipped = texts.sparkSession.sparkContext.broadcast(samples)

    def run(batches):
        import pyarrow as pa

        size = lambda s: len(zlib.compress(s, 9))
        known = {k: (v.encode(), size(v.encode())) for k, v in shipped.value.items()}
        for b in batches:
            at, langs, out = [], [], []
            for i, t in enumerate(b.column("text").to_pylist()):
                x = (t or "").encode()
                own = size(x)
                for k, (y, n) in known.items():
                    both = size(y + x)
                    at.append(i), langs.append(k), out.append(1_000_000 * (both - n) if form == "delta" else int(1e6 * (both - min(own, n)) / max(own, n)))
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at, pa.int32())), pa.array(langs, pa.string()), pa.array(out, pa.int64())], names=["doc_id", "lang", "mb"])

    return texts.select("doc_id", "text").mapInArrow(run, T.StructType([texts.schema["doc_id"], *T._parse_datatype_string("lang string, mb long").fields]))
