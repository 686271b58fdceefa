"""Segmentation of whole columns of texts: the kernel inside Arrow batches, and what is done with segments."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from langseg.operators import kernel

SEGMENTS = "gamma double, seg_ix int, start int, end int, lang string, bits_mb long"


def segment(texts: DataFrame, models: dict[int, dict], gammas: tuple[float, ...] = (16.0,), borders: str = "any", boundary: str = "strict", adjacency: str = "top2", exact_segments: int | None = None, prior: dict[str, float] | None = None, min_len: int = 1, border_chars: str = " ", totals: bool = False, slack: float | None = None) -> DataFrame:
    """(doc_id, gamma, seg_ix, start, end, lang, bits_mb): every text's best segments for each gamma.

    texts: doc_id, text; fold (which model; the first without it); with
    borders="given" an array column `borders` of offsets where segments may
    begin; an array column `languages`, if there is one, restricts each text's languages (null: all). Null and
    empty texts have no segments. totals adds the optimum of the whole text. slack prunes each text's languages first, as candidates() does, in the same pass.
    No shuffle: texts are segmented where they are read.
    """
    shipped = texts.sparkSession.sparkContext.broadcast(models)  # as large as the samples, whatever the corpus
    given, restricted, folded = borders == "given", "languages" in texts.columns, "fold" in texts.columns
    cols = ["doc_id", "text", *(["fold"] if folded else []), *(["borders"] if given else []), *(["languages"] if restricted else [])]
    schema = T.StructType([texts.schema["doc_id"], *T._parse_datatype_string(SEGMENTS + (", total_mb long" if totals else "")).fields])

    def run(batches):
        import pyarrow as pa

        from pyspark.sql.pandas.types import to_arrow_type

        types = [to_arrow_type(f.dataType) for f in schema]
        any_model = next(iter(shipped.value.values()))
        for b in batches:
            n = b.num_rows
            text = [t or "" for t in b.column("text").to_pylist()]
            fold = b.column("fold").to_pylist() if folded else [None] * n
            out: list = [None] * n
            for f in dict.fromkeys(fold):
                ix = [i for i in range(n) if fold[i] == f]
                model = shipped.value.get(f, any_model) if f is not None else any_model
                pick = lambda name: [v for i, v in enumerate(b.column(name).to_pylist()) if fold[i] == f]  # noqa: B023, E731
                found = kernel.segment_texts(model, [text[i] for i in ix], list(gammas), [x or [] for x in pick("borders")] if given else borders, boundary, adjacency, exact_segments, pick("languages") if restricted else None, prior, min_len, border_chars, slack)
                for i, r in zip(ix, found):
                    out[i] = (r, model["langs"])
            at, cols_ = [], [[] for _ in range(len(types) - 1)]
            for i, (per_gamma, langs) in enumerate(out):
                for g, (total, segs) in zip(gammas, per_gamma):
                    for k, (s, e, l, bits) in enumerate(segs):
                        at.append(i)
                        for c, v in zip(cols_, (float(g), k, s, e, langs[l], bits, total)):
                            c.append(v)
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at, pa.int32())), *(pa.array(c, t) for c, t in zip(cols_, types[1:]))], names=schema.names)

    return in_batches(texts.select(*cols), run, schema)


#: Bytes of an Arrow batch on its way to a Python worker; a single text may be longer.
BATCH_BYTES = 4 << 20


def in_batches(df: DataFrame, run, schema) -> DataFrame:
    """df.mapInArrow(run, schema) with batches bounded by bytes, not only by rows."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    return df.mapInArrow(run, schema)


def timed(texts: DataFrame, models: dict[int, dict], gamma: float = 16.0, **options) -> DataFrame:
    """(doc_id, n_chars, n_segments, seconds): each text segmented by itself, and the time that took; texts: doc_id, fold, text."""
    shipped = texts.sparkSession.sparkContext.broadcast(models)

    def run(batches):
        import time

        import pyarrow as pa

        for b in batches:
            rows = []
            for fold, t in zip(b.column("fold").to_pylist(), b.column("text").to_pylist()):
                model = shipped.value.get(fold, next(iter(shipped.value.values())))
                began = time.perf_counter()
                segs = kernel.segment_texts(model, [t or ""], [gamma], **options)[0][0][1]
                rows.append((len(t or ""), len(segs), time.perf_counter() - began))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *(pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.int32(), pa.int32(), pa.float64())))], names=["doc_id", "n_chars", "n_segments", "seconds"])

    return in_batches(texts.select("doc_id", "fold", "text"), run, T.StructType([texts.schema["doc_id"], *T._parse_datatype_string("n_chars int, n_segments int, seconds double").fields]))


def overhead_mbits(n_chars: Column, n_langs: Column | int, gamma: Column | float) -> Column:
    """What a segment costs beside its characters: its place, its language, its model."""
    n = F.lit(n_langs) if isinstance(n_langs, int) else n_langs
    g = F.lit(gamma) if isinstance(gamma, (int, float)) else gamma
    return F.round(F.lit(1e6) * (F.log2(n_chars) + F.log2(n) + g)).cast("long")


def describe_length(segments: DataFrame, texts: DataFrame | None = None, full: bool = False) -> DataFrame:
    """(doc_id, gamma, n_segments, mb); full adds the length of the number of segments, which all segmentations share."""
    d = segments.groupBy("doc_id", "gamma").agg(F.count("*").alias("n_segments"), F.sum("bits_mb").alias("mb"))
    if not full:
        return d
    n = texts.select(F.col("doc_id").alias("d"), F.round(F.lit(1e6) * F.log2(F.length("text"))).cast("long").alias("count_mb"))
    return d.join(n, F.col("doc_id") == F.col("d")).select("doc_id", "gamma", "n_segments", (F.col("mb") + F.col("count_mb")).alias("mb"))


def border_mask(text: Column, chars: str = " ") -> Column:
    """Offsets at which a segment may begin when borders are limited to certain characters."""
    return F.filter(F.transform(F.sequence(F.lit(1), F.greatest(F.length(text) - 1, F.lit(1))), lambda i: F.when((i < F.length(text)) & F.contains(F.lit(chars), F.substring(text, i, F.lit(1))), i)), lambda i: i.isNotNull())


def merge_islands(segments: DataFrame, *keys: str) -> DataFrame:
    """Neighbouring segments of one language as one: (keys, seg_ix, start, end, lang)."""
    w = W.partitionBy(*keys).orderBy("start")
    s = segments.withColumn("new", F.coalesce((F.lag("lang").over(w) != F.col("lang")).cast("int"), F.lit(1)))
    s = s.withColumn("island", F.sum("new").over(w))
    return s.groupBy(*keys, "island").agg(F.min("start").alias("start"), F.max("end").alias("end"), F.first("lang").alias("lang")).withColumn("seg_ix", (F.col("island") - 1).cast("int")).drop("island")


def covering(offsets: DataFrame, segments: DataFrame) -> DataFrame:
    """(doc_id, at, lang): the segment that covers each offset (doc_id, at). Both go through one window, so no offset meets more than its own segment."""
    kind = F.lit(None).cast("string")
    rows = segments.select("doc_id", F.col("start").alias("at"), F.lit(0).alias("asked"), "lang").unionByName(offsets.select("doc_id", "at", F.lit(1).alias("asked"), kind.alias("lang")))
    w = W.partitionBy("doc_id").orderBy("at", "asked").rowsBetween(W.unboundedPreceding, 0)
    return rows.withColumn("lang", F.last("lang", ignorenulls=True).over(w)).filter("asked = 1").select("doc_id", "at", "lang")


def pieces(segments: DataFrame, texts: DataFrame, *keep: str) -> DataFrame:
    """segments with the text of each."""
    t = texts.select(F.col("doc_id").alias("d"), F.col("text").alias("whole"), *keep)
    return segments.join(t, F.col("doc_id") == F.col("d")).withColumn("piece", F.substring(F.col("whole"), F.col("start") + 1, F.col("end") - F.col("start"))).drop("d", "whole")


def drop_major(segments: DataFrame, texts: DataFrame, majors: tuple[str, ...] = ("en",)) -> DataFrame:
    """(doc_id, text): each text without its stretches in major languages; texts of which nothing stays are gone."""
    p = pieces(segments.filter(~F.col("lang").isin(*majors)), texts)
    return p.groupBy("doc_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("start", "piece"))), lambda x: x["piece"]), "").alias("text"))


def corpus_by_language(segments: DataFrame, texts: DataFrame, min_chars: int = 40) -> DataFrame:
    """(lang, doc_id, start, piece): long stretches under their language, ready for a write partitioned by lang."""
    return pieces(segments, texts).filter(F.length("piece") >= min_chars).select("lang", "doc_id", "start", "piece")


def candidates(texts: DataFrame, model: dict, window: int = 64, slack: float = 0.5) -> DataFrame:
    """(doc_id, text, languages): for each text the languages within `slack` bits a character of the best on some window, for segment()."""
    shipped = texts.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            out = []
            for t in b.column("text").to_pylist():
                c = kernel.Costs(shipped.value, t or "")
                if t:
                    c.prune(window, slack)
                out.append([shipped.value["langs"][i] for i in c.use] if t else [])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(out, pa.list_(pa.string()))], names=["doc_id", "text", "languages"])

    return in_batches(texts.select("doc_id", "text"), run, T.StructType([texts.schema["doc_id"], *T._parse_datatype_string("text string, languages array<string>").fields]))


def identify(texts: DataFrame, models: dict[int, dict], *keep: str) -> DataFrame:
    """(doc_id, keep, lang, bits_mb, second_lang, margin_mb): identification inside the kernel, without a shuffle. Works on streams as well."""
    shipped = texts.sparkSession.sparkContext.broadcast(models)
    folded, first_columns = "fold" in texts.columns, ["doc_id", *keep]

    def run(batches):
        import numpy as np
        import pyarrow as pa

        first = next(iter(shipped.value.values()))
        for b in batches:
            out = []
            folds = b.column("fold").to_pylist() if folded else [None] * b.num_rows
            for t, f in zip(b.column("text").to_pylist(), folds):
                model = first if f is None else shipped.value.get(f, first)
                if not t:
                    out.append((None, 0, None, 0))
                    continue
                total = kernel.Costs(model, t).sums()
                order = np.argsort(total, kind="stable")
                second = int(order[1]) if len(order) > 1 else None
                out.append((model["langs"][order[0]], int(total[order[0]]), None if second is None else model["langs"][second], 0 if second is None else int(total[second] - total[order[0]])))
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in first_columns), *(pa.array([o[k] for o in out], t) for k, t in enumerate((pa.string(), pa.int64(), pa.string(), pa.int64())))], names=[*first_columns, "lang", "bits_mb", "second_lang", "margin_mb"])

    schema = T.StructType([*(texts.schema[c] for c in first_columns), *T._parse_datatype_string("lang string, bits_mb long, second_lang string, margin_mb long").fields])
    return in_batches(texts.select(*dict.fromkeys([*first_columns, "text", *(["fold"] if folded else [])])), run, schema)
