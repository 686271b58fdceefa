"""From the given tables to monolingual samples: cleaning, lines, folds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

FOLDS = 5
PART = 2000
#: Lines looked at for each language and fold unless more are asked for, and characters taken of each: enough for PART, whatever the corpus.
MOST_LINES, LINE_SAMPLE = 40, 400
SHINGLE = 30


def lines(df: DataFrame, *keep: str, text: str = "text") -> DataFrame:
    """(keep, at, line): a row for each line."""
    return df.select(*keep, F.posexplode(F.split(text, "\n")).alias("at", "line"))


def clean_pool(documents: DataFrame, labels: DataFrame) -> DataFrame:
    """Texts labelled good and not toxic."""
    good = labels.filter("quality = 1 AND toxic = 0").select(F.col("doc_id").alias("good_id"))
    return documents.join(good, F.col("doc_id") == F.col("good_id")).select("doc_id", "lang", "text")


def clean_lines(pool: DataFrame, min_chars: int = 40) -> DataFrame:
    """(lang, line): the different lines that are no stubs."""
    return lines(pool, "lang").filter(F.length("line") >= min_chars).select("lang", "line").distinct()


#: Kinds of markup in the order they go; fixed values.
_BLANKED = (r"(?is)<(script|style)\b.*?</\1>", r"(?s)<!--.*?-->")
_BREAKS = r"(?i)</?(?:p|div|br|li|ul|ol|h[1-6]|tr|td|th|table|article|section|nav|aside|header|footer|title|head|body|html|blockquote|pre)\b[^>]*>"
_ENTITIES = (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&"))


def page_text(html: Column) -> Column:
    """A page's text: scripts, styles, comments and tags out, a line for each block, entities decoded."""
    for pattern in _BLANKED:
        html = F.regexp_replace(html, pattern, "")
    html = F.regexp_replace(F.regexp_replace(html, _BREAKS, "\n"), r"<[^>]*>", "")
    for name, char in _ENTITIES:
        html = F.replace(html, F.lit(name), F.lit(char))
    return F.trim(F.regexp_replace(F.regexp_replace(html, r"[ \t]+", " "), r" ?\n[ \n]*", "\n"), F.lit(" \n"))


def page_lang(html: Column) -> Column:
    return F.nullif(F.regexp_extract(html, r'<html[^>]*\blang="([a-z]+)"', 1), F.lit(""))


def noisy_lines(pages: DataFrame, min_chars: int = 40) -> DataFrame:
    """(page_id, lang, at, line): long lines of pages under the language that the page declares."""
    texts = pages.select("page_id", page_lang(F.col("html")).alias("lang"), page_text(F.col("html")).alias("text"))
    return lines(texts, "page_id", "lang").filter(F.length("line") >= min_chars)


def normalized(line: Column) -> Column:
    """A line in lower case, runs of digits as one 0 and runs of spaces as one: an option for training text, which otherwise keeps its form."""
    return F.regexp_replace(F.regexp_replace(F.lower(line), "[0-9]+", "0"), " +", " ")


def folded(lines_: DataFrame, folds: int = FOLDS) -> DataFrame:
    """(lang, line, h, fold): the fold follows the line itself, so that equal lines share one."""
    h = F.md5(F.lower(F.regexp_replace("line", " +", " ")))
    return lines_.select("lang", "line", h.alias("h")).withColumn("fold", (F.conv(F.substring("h", 1, 8), 16, 10).cast("long") % folds).cast("int"))


def candidates(folded_: DataFrame, most_lines: int = MOST_LINES) -> DataFrame:
    """(lang, fold, rn, line): the first lines of each language and fold in hash order; ranks are limited before the shuffle."""
    rn = F.row_number().over(W.partitionBy("lang", "fold").orderBy("h", "line"))
    return folded_.withColumn("rn", rn).filter(F.col("rn") <= most_lines).select("lang", "fold", "rn", F.substring("line", 1, LINE_SAMPLE).alias("line"))


def shingles(lines_: DataFrame, *keep: str) -> DataFrame:
    n = F.length("line") - (SHINGLE - 1)
    return lines_.filter(n >= 1).select(*keep, F.explode(F.transform(F.sequence(F.lit(1), n), lambda i: F.substring(F.col("line"), i, F.lit(SHINGLE)))).alias("s"))


def without_leaks(candidates_: DataFrame) -> DataFrame:
    """candidates without lines that share a long run of characters with a line of a lower fold."""
    s = shingles(candidates_, "lang", "fold", "rn")
    least = s.groupBy("s").agg(F.min("fold").alias("least"))
    leaking = s.join(least, "s").filter("least < fold").select("lang", "fold", "rn").distinct()
    return candidates_.join(leaking, ["lang", "fold", "rn"], "left_anti")


def parts(kept: DataFrame, chars: int = PART) -> DataFrame:
    """(lang, fold, text): the first `chars` characters of each language and fold."""
    joined = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("rn", "line"))), lambda x: x["line"]), "\n")
    return kept.groupBy("lang", "fold").agg(F.substring(joined, 1, chars).alias("text"))


def samples(lines_: DataFrame, chars: int = PART, most_lines: int = MOST_LINES) -> DataFrame:
    """Lines to parts of `chars` characters, leaks removed; most_lines bounds the lines looked at for each."""
    return parts(without_leaks(candidates(folded(lines_), most_lines)), chars)


def training(parts_: DataFrame) -> DataFrame:
    """(lang, fold, text): for each held-out fold, the other folds' text."""
    held = parts_.select(F.col("fold").alias("held")).distinct()
    pairs = parts_.join(held, F.col("fold") != F.col("held"))
    return pairs.groupBy("lang", F.col("held").alias("fold")).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(pairs["fold"].alias("f"), "text"))), lambda x: x["text"]), "\n").alias("text"))


def languages(documents: DataFrame) -> DataFrame:
    """(lang, lx): the languages, numbered in order."""
    return documents.select("lang").filter("lang IS NOT NULL").distinct().withColumn("lx", (F.row_number().over(W.orderBy("lang")) - 1).cast("int"))


def draw(*what: Column | str) -> Column:
    """A number drawn by hash: 32 bits of the md5 of what is named."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[F.lit(w) if isinstance(w, str) else w.cast("string") for w in what])), 1, 8), 16, 10).cast("long")
