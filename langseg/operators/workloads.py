"""Test sets with known borders, made from monolingual parts by hashed draws."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from langseg.operators.segment import in_batches
from langseg.operators.textprep import draw
from langseg.plans.scratch import once

SEED = "42"
LENGTHS = (40, 80, 120, 160)
GOLD = "array<struct<start:int,end:int,lang:string>>"


def portion(text: Column, at: Column, n: Column | int) -> Column:
    return F.substring(text, at.cast("int") + 1, F.lit(n) if isinstance(n, int) else n)


def probes(parts: DataFrame, langs: DataFrame, per_part: int, chars: int = 100, fold: int | None = None) -> DataFrame:
    """(doc_id, lang, fold, text): texts to identify, at drawn places of each part."""
    p = parts.join(F.broadcast(langs), "lang")
    p = p if fold is None else p.filter(F.col("fold") == fold)
    p = p.withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(per_part - 1))))
    at = draw(SEED, F.col("lang"), F.col("fold"), F.col("j")) % (F.length("text") - (chars - 1))
    return p.select((F.col("lx") * 1000 + F.col("fold") * 100 + F.col("j")).alias("doc_id"), "lang", "fold", portion(F.col("text"), at, chars).alias("text"))


def two_part(parts: DataFrame, langs: DataFrame, chars: int = 100, replicas: int = 1) -> DataFrame:
    """(doc_id, lang_a, lang_b, fold_a, fold_b, text, border): all ordered pairs of languages, all pairs of folds."""
    p = parts.join(F.broadcast(langs), "lang")
    a = p.select(*[F.col(c).alias(f"{c}_a") for c in p.columns])
    b = p.select(*[F.col(c).alias(f"{c}_b") for c in p.columns])
    x = a.join(b, F.col("lang_a") != F.col("lang_b")).withColumn("r", F.explode(F.sequence(F.lit(0), F.lit(replicas - 1))))
    at = lambda s: draw(SEED, F.lit(s), F.col("lang_a"), F.col("lang_b"), F.col("fold_a"), F.col("fold_b"), F.col("r")) % (F.length(f"text_{s}") - (chars - 1))
    # room for a thousand languages
    ids = (((F.col("r").cast("long") * 1000 + F.col("lx_a")) * 1000 + F.col("lx_b")) * 5 + F.col("fold_a")) * 5 + F.col("fold_b")
    return x.select(ids.cast("long").alias("doc_id"), "lang_a", "lang_b", "fold_a", "fold_b", F.concat(portion(F.col("text_a"), at("a"), chars), portion(F.col("text_b"), at("b"), chars)).alias("text"), F.lit(chars).alias("border"))


def k_part(parts: DataFrame, langs: DataFrame, cases: int = 1000, align: str = "any", most: int = 5, fold: int | None = None) -> DataFrame:
    """(doc_id, fold, k, text, gold): one to five portions in drawn languages, lengths and order; k counts gold segments.

    align="space": a portion is cut after its last space, so that it ends there. fold: of all cases, in place of a drawn one.
    """
    spark = parts.sparkSession
    n = langs.count()
    c = spark.range(cases).select(F.col("id").alias("doc_id"), (draw(SEED, F.lit("fold"), F.col("id")) % 5 if fold is None else F.lit(fold)).cast("int").alias("fold"), (draw(SEED, F.lit("k"), F.col("id")) % most + 1).cast("int").alias("k0"))
    s = c.withColumn("j", F.explode(F.sequence(F.lit(0), F.col("k0") - 1)))
    d = lambda what: draw(SEED, F.lit(what), F.col("doc_id"), F.col("j"))
    s = s.select("doc_id", "fold", "j", (d("lang") % n).cast("int").alias("lx"), F.element_at(F.array(*map(F.lit, LENGTHS)), (d("length") % len(LENGTHS)).cast("int") + 1).alias("n"), d("place").alias("place"), d("order").alias("order"))
    s = s.join(F.broadcast(langs), "lx").join(F.broadcast(parts), ["lang", "fold"])
    raw = portion(F.col("text"), F.col("place") % (F.length("text") - F.col("n") + 1), F.col("n"))
    s = s.select("doc_id", "fold", "j", "order", "lang", raw.alias("raw"))
    if align == "space":
        last = F.length("raw") - F.locate(" ", F.reverse("raw")) + 1
        s = s.withColumn("raw", F.when(F.col("raw").contains(" "), F.substring(F.col("raw"), F.lit(1), last)).otherwise(F.col("raw")))
    w = W.partitionBy("doc_id").orderBy("order", "j")
    s = s.withColumn("end", F.sum(F.length("raw")).over(w)).withColumn("start", F.col("end") - F.length("raw")).withColumn("new", F.coalesce((F.lag("lang").over(w) != F.col("lang")).cast("int"), F.lit(1)))
    s = s.withColumn("seg", F.sum("new").over(w))
    segs = s.groupBy("doc_id", "fold", "seg").agg(F.min("start").cast("int").alias("start"), F.max("end").cast("int").alias("end"), F.min("lang").alias("lang"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("start", "raw"))), lambda x: x["raw"]), "").alias("raw"))
    return segs.groupBy("doc_id", "fold").agg(F.count("*").cast("int").alias("k"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("start", "raw"))), lambda x: x["raw"]), "").alias("text"), F.array_sort(F.collect_list(F.struct("start", "end", "lang"))).cast(GOLD).alias("gold"))


#: Letters whose order a dialect changes; fixed values.
LETTERS = "abcdefghijklmnopqrstuvwxyzäöüßñçéèêáíóú"
#: First code points of the scripts that every fifth dialect is written in, in turn; fixed values.
SCRIPTS = {"Cyrillic": 0x0430, "Devanagari": 0x0905, "Arabic": 0x0621}


def alphabet_of(script: str) -> str:
    """As many letters of a script as LETTERS has."""
    return "".join(chr(SCRIPTS[script] + i) for i in range(len(LETTERS)))


def dialects(parts: DataFrame, n: int = 240, closeness: tuple[int, ...] = (2, 4, 8, 38)) -> DataFrame:
    """(dialect, base, closeness, script, fold, text): each base language with drawn letters moved one step round a drawn order, every fifth one in lower case and in another script."""
    bases = parts.sparkSession.createDataFrame(parts.select("lang").distinct().collect(), "base string")  # a row per language
    letters = F.split(F.lit(LETTERS), "")
    made = bases.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(-(-n // 4) - 1))))
    key = F.array_sort(F.transform(letters, lambda c: F.struct(F.md5(F.concat_ws("|", F.lit(SEED), F.col("base"), F.col("i").cast("string"), c)).alias("h"), c.alias("c"))))
    made = made.withColumn("closeness", F.element_at(F.array(*map(F.lit, closeness)), F.col("i") % len(closeness) + 1)).withColumn("from", F.array_join(F.transform(F.slice(key, F.lit(1), F.col("closeness")), lambda x: x["c"]), ""))
    script = F.when(F.col("i") % 5 == 4, F.element_at(F.array(*map(F.lit, SCRIPTS)), F.floor(F.col("i") / 5).cast("int") % len(SCRIPTS) + 1)).otherwise("Latin")
    made = once(made.withColumns({"to": F.concat(F.substring("from", 2, 100), F.substring("from", 1, 1)), "script": script}))  # n rows
    x = parts.join(F.broadcast(made), F.col("lang").eqNullSafe(F.col("base")))
    # a place where the moved letters stand is found in one string and read from the other
    moved = F.array_join(F.transform(F.split("text", ""), lambda c: F.when((c != "") & F.contains(F.col("from"), c), F.substring(F.col("to"), F.instr(F.col("from"), c), F.lit(1))).otherwise(c)), "")
    for name in SCRIPTS:
        moved = F.when(F.col("script") == name, F.translate(F.lower(moved), LETTERS, alphabet_of(name))).otherwise(moved)
    return x.select(F.concat_ws("-", "base", F.lpad(F.col("i").cast("string"), 3, "0")).alias("dialect"), "base", "closeness", "script", "fold", moved.alias("text"))


#: Characters of passages that one automaton holds; more are looked for in several passes.
PASSAGE_CHARS = 20_000_000


def embedded_gold(documents: DataFrame, benchmark: DataFrame, host_not: str = "en") -> DataFrame:
    """(doc_id, host_lang, n_chars, item_id, start, end): every occurrence of a benchmark passage in texts of other languages.

    Texts are read once, in time that grows with their length and not with the number of passages.
    """
    b = benchmark.select("item_id", F.col("text").alias("passage")).filter(F.length("passage") > 0)
    d = documents.filter(F.col("lang") != host_not).select("doc_id", F.col("lang").alias("host_lang"), "n_chars", "text")
    passes = max(1, -(-(b.agg(F.sum(F.length("passage"))).first()[0] or 0) // PASSAGE_CHARS))
    out = None
    for k in range(passes):
        part = [tuple(r) for r in b.filter(F.pmod(F.xxhash64("item_id"), F.lit(passes)) == k).collect()]
        hits = _occurring(d, part, benchmark.schema["item_id"])
        out = hits if out is None else out.unionByName(hits)
    return out


def _occurring(texts: DataFrame, passages: list[tuple], item_id: T.StructField) -> DataFrame:
    shipped = texts.sparkSession.sparkContext.broadcast(passages)

    def run(batches):
        import ahocorasick
        import pyarrow as pa

        from pyspark.sql.pandas.types import to_arrow_type

        found = ahocorasick.Automaton()
        by: dict[str, list] = {}
        for i, p in shipped.value:
            by.setdefault(p, []).append(i)
        for p, ids in by.items():
            found.add_word(p, (len(p), ids))
        if by:
            found.make_automaton()
        for batch in batches:
            at, rows = [], []
            for k, t in enumerate(batch.column("text").to_pylist() if by else []):
                for end, (n, ids) in found.iter(t or ""):
                    at += [k] * len(ids)
                    rows += [(i, end + 1 - n, end + 1) for i in ids]
            cols = list(zip(*rows)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([*(batch.column(c).take(pa.array(at, pa.int32())) for c in ("doc_id", "host_lang", "n_chars")), pa.array(cols[0], to_arrow_type(item_id.dataType)), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.int32())], names=schema.names)

    schema = T.StructType([*(texts.schema[c] for c in ("doc_id", "host_lang", "n_chars")), item_id, T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())])
    return in_batches(texts, run, schema)


def dialogues(conversations: DataFrame) -> DataFrame:
    """(conv_id, text, turns): turns in order, one line each, and where each begins."""
    w = W.partitionBy("conv_id").orderBy("turn").rowsBetween(W.unboundedPreceding, -1)
    t = conversations.select("conv_id", "turn", F.coalesce("text", F.lit("")).alias("text")).withColumn("start", F.coalesce(F.sum(F.length("text") + 1).over(w), F.lit(0)).cast("int"))
    return t.groupBy("conv_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "text"))), lambda x: x["text"]), "\n").alias("text"), F.transform(F.array_sort(F.collect_list(F.struct("turn", "start"))), lambda x: x["start"]).alias("turns"))


def length_ladder(cases: DataFrame, sizes: tuple[int, ...] = (250, 500, 1000, 2000, 4000, 8000), joined: int = 60) -> DataFrame:
    """(doc_id, fold, n_chars, text): texts of each size, cut from the cases of a fold in a row (the first `joined` cases)."""
    row = cases.filter(F.col("doc_id") < joined).groupBy("fold").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("doc_id", "text"))), lambda x: x["text"]), "").alias("all"))
    s = row.withColumn("n_chars", F.explode(F.array(*map(F.lit, sizes)))).filter(F.length("all") >= F.col("n_chars"))
    return s.select((F.col("n_chars") * 10 + F.col("fold")).cast("long").alias("doc_id"), "fold", "n_chars", F.substring(F.col("all"), F.lit(1), F.col("n_chars")).alias("text"))
