"""Line dedup by a fixed-depth template tree. DataFrame functions only.

A line's path in the tree is its token count and its `DEPTH` leading tokens,
tokens with a digit counting as the variable field `<*>`. Within a leaf the
lines' consensus is the most frequent token at each place; a line that agrees
with it in at least `SIMILARITY` of the places after the leading ones belongs to
the leaf's generalised template, where the other places are variable fields;
any other line is a template of its own. A template recurs when texts with
different ids hold lines of it. Its lines are dropped from all texts but the one
with the smallest id (keep_first=False: from that one too).

Shuffled per line are two hashes and a place, not the line. Lines themselves are only
fetched for leaves that hold different lines, one line of each kind, by text
and place, so that a line which a third of all texts share costs as much as any other.
Hashes of lines are only compared within one leaf, so that two of 64 bits meet by chance only in a leaf of billions.

Defined cases: null texts stay null; lines with fewer than `LEAST_TOKENS` tokens stay
(headings, list items, blank lines); lines of rows without an id are never
dropped nor counted; rows that share an id count as one text; a text whose every
line is dropped is left empty; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from langseg.llm.common import cut, stored

DEPTH = 3
SIMILARITY = 0.6
LEAST_TOKENS = 4
#: A whole token that has a digit; begins after white space only, and never backtracks.
_VARIABLE = r"(?<![^\x20\x09-\x0D])[^\x20\x09-\x0D0-9]*+[0-9][^\x20\x09-\x0D]*+"


def masked(text: Column) -> Column:
    """The text with single spaces for other white space than line ends, and tokens with a digit as <*>."""
    odd = F.contains(text, F.lit("  "))
    for c in "\t\x0b\x0c\r":
        odd = odd | F.contains(text, F.lit(c))
    plain = F.when(odd, F.regexp_replace(text, r"[\x20\x09\x0B-\x0D]+", " ")).otherwise(text)
    return F.when(text.rlike("[0-9]"), F.regexp_replace(plain, _VARIABLE, "<*>")).otherwise(plain)


def template_lines(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", least_tokens: int = LEAST_TOKENS) -> DataFrame:
    """(doc_id, at, line, n, leaf, kind): every line that can be a template's; leaf and kind are hashes of its path and of itself."""
    lines = docs.filter(F.col(doc_id).isNotNull()).select(F.col(doc_id).alias("doc_id"), F.posexplode(F.split(masked(F.col(text)), "\n")).alias("at", "raw"))
    lines = lines.select("doc_id", "at", F.trim("raw").alias("line"))
    lines = lines.withColumn("n", F.octet_length("line") - F.octet_length(F.replace("line", F.lit(" "), F.lit(""))) + 1).filter(F.col("n") >= least_tokens)
    return lines.withColumn("leaf", F.xxhash64("n", F.substring_index("line", " ", DEPTH))).withColumn("kind", F.xxhash64("line"))


def templates(docs: DataFrame, lines: DataFrame, doc_id: str = "doc_id", text: str = "text", least_tokens: int = LEAST_TOKENS) -> DataFrame:
    """(leaf, kind, template, least, most): the template of each kind of line; least and most are the smallest and largest ids with lines of the template."""
    kinds = cut(lines.groupBy("leaf", "kind").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most"), F.min(F.struct("doc_id", "at")).alias("where")))
    shared = kinds.join(kinds.groupBy("leaf").agg(F.count("*").alias("c")).filter("c > 1").select("leaf"), "leaf")
    asked = shared.select(F.col("where.doc_id").alias("d"), F.col("where.at").alias("a"))
    words = template_lines(docs, doc_id, text, least_tokens).join(asked, (F.col("doc_id") == F.col("d")) & (F.col("at") == F.col("a"))).select("leaf", "kind", F.split("line", " ").alias("tokens"), "n").dropDuplicates(["leaf", "kind"])
    words = stored(words, "template-lines")
    counts = words.select("leaf", F.posexplode("tokens").alias("place", "token")).filter(F.col("place") >= DEPTH).groupBy("leaf", "place", "token").agg(F.count("*").alias("c"))
    mode = counts.groupBy("leaf", "place").agg(F.max(F.struct("c", "token")).alias("m")).groupBy("leaf").agg(F.transform(F.array_sort(F.collect_list(F.struct("place", "m.token"))), lambda x: x["token"]).alias("consensus"))
    rest = F.slice("tokens", F.lit(DEPTH + 1), F.col("n").cast("int"))
    same = F.size(F.filter(F.zip_with(rest, "consensus", lambda a, b: a == b), lambda x: x))
    general = words.join(mode, "leaf").filter(same >= SIMILARITY * (F.col("n") - DEPTH)).select(F.col("leaf").alias("l"), F.col("kind").alias("k"))
    named = kinds.join(general, (F.col("leaf") == F.col("l")) & (F.col("kind") == F.col("k")), "left").select("leaf", "kind", F.when(F.col("k").isNull(), F.col("kind")).alias("template"), "least", "most")
    wide = named.filter("template IS NULL").groupBy("leaf").agg(F.min("least").alias("lo"), F.max("most").alias("hi")).withColumnRenamed("leaf", "w")
    return named.join(wide, (F.col("leaf") == F.col("w")) & F.col("template").isNull(), "left").select("leaf", "kind", "template", F.coalesce("lo", "least").alias("least"), F.coalesce("hi", "most").alias("most"))


def dropped_lines(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", keep_first: bool = True, least_tokens: int = LEAST_TOKENS) -> DataFrame:
    """(id, drop): for each id with lines to drop, their places."""
    lines = cut(template_lines(docs, doc_id, text, least_tokens).select("doc_id", "at", "leaf", "kind"))
    again = templates(docs, lines, doc_id, text, least_tokens).filter("least < most").select(F.col("leaf").alias("l"), F.col("kind").alias("k"), "least")
    out = lines.join(again, (F.col("leaf") == F.col("l")) & (F.col("kind") == F.col("k")))
    if keep_first:
        out = out.filter(F.col("doc_id") != F.col("least"))
    return out.groupBy(F.col("doc_id").alias("id")).agg(F.collect_set("at").alias("drop"))


def without_recurring_lines(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", keep_first: bool = True, least_tokens: int = LEAST_TOKENS) -> DataFrame:
    """docs with recurring lines taken out of the text, and n_lines and n_dropped beside."""
    drop = dropped_lines(docs, doc_id, text, keep_first, least_tokens)
    lines = F.split(text, "\n")
    # bound once as a struct, so that the lambda doesn't split the text again for every line
    bound = F.array(F.struct(lines.alias("lines"), F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), "drop").alias("stay")))
    kept = F.transform(bound, lambda s: F.array_join(F.transform(s["stay"], lambda i: F.element_at(s["lines"], i + 1)), "\n"))[0]
    # names clash as Spark compares them, whatever their case
    clean = docs.drop(*[c for c in docs.columns if c.lower() in ("id", "drop", "n_lines", "n_dropped")])
    return clean.join(drop, F.col(doc_id) == F.col("id"), "left").select(
        *[(F.when(F.col("drop").isNull(), F.col(text)).otherwise(kept).alias(text) if c == text else F.col(c)) for c in clean.columns],
        F.coalesce(F.size(lines), F.lit(0)).cast("long").alias("n_lines"), F.coalesce(F.size("drop"), F.lit(0)).cast("long").alias("n_dropped"),
    )


def digest(docs: DataFrame) -> DataFrame:
    """The query's columns: doc_id, n_lines, n_dropped, and the digest of the text that stays."""
    r = without_recurring_lines(docs.select("doc_id", "text"))
    return r.select("doc_id", F.when(F.col("text").isNull(), 0).otherwise(F.col("n_lines")).cast("long").alias("n_lines"), F.greatest("n_dropped", F.lit(0)).cast("long").alias("n_dropped"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


#: The same in DuckDB.
SQL = r"""
WITH raw AS (
  SELECT doc_id, text, string_split(text, chr(10)) AS ls FROM documents
), l0 AS (
  SELECT doc_id, unnest(ls) AS raw, generate_subscripts(ls, 1) AS pl FROM raw WHERE doc_id IS NOT NULL
), l AS (
  SELECT doc_id, pl, list_transform(list_filter(regexp_split_to_array(raw, '[\x20\x09-\x0D]+'), lambda x: x <> ''), lambda x: CASE WHEN regexp_matches(x, '[0-9]') THEN '<*>' ELSE x END) AS tk FROM l0
), line AS (
  SELECT doc_id, pl, tk, len(tk) AS n, concat_ws(' ', len(tk)::VARCHAR, tk[1], tk[2], tk[3]) AS leaf, array_to_string(tk, ' ') AS kind FROM l WHERE len(tk) >= 4
), kinds AS (
  SELECT leaf, kind, any_value(tk) AS tk, any_value(n) AS n, min(doc_id) AS lo, max(doc_id) AS hi FROM line GROUP BY leaf, kind
), places AS (
  SELECT leaf, unnest(tk) AS token, generate_subscripts(tk, 1) AS place FROM kinds
), modes AS (
  SELECT leaf, place, token FROM (SELECT leaf, place, token, row_number() OVER (PARTITION BY leaf, place ORDER BY count(*) DESC, token DESC) AS r FROM places WHERE place > 3 GROUP BY leaf, place, token) WHERE r = 1
), agree AS (
  SELECT p.leaf, k.kind, sum(CASE WHEN p.token = m.token THEN 1 ELSE 0 END) AS same
  FROM kinds k, (SELECT leaf, kind, unnest(tk) AS token, generate_subscripts(tk, 1) AS place FROM kinds) p, modes m
  WHERE k.leaf = p.leaf AND k.kind = p.kind AND m.leaf = p.leaf AND m.place = p.place GROUP BY p.leaf, k.kind
), named AS (
  SELECT k.*, same >= 0.6 * (n - 3) AS general FROM kinds k JOIN agree a ON k.leaf = a.leaf AND k.kind = a.kind
), spread AS (
  SELECT leaf, kind, CASE WHEN general THEN min(lo) OVER (PARTITION BY leaf, general) ELSE lo END AS lo, CASE WHEN general THEN max(hi) OVER (PARTITION BY leaf, general) ELSE hi END AS hi FROM named
), dropped AS (
  SELECT doc_id, pl FROM line JOIN spread USING (leaf, kind) WHERE lo < hi AND doc_id <> lo
), per AS (
  SELECT doc_id, list(pl) AS gone FROM dropped GROUP BY doc_id
)
SELECT r.doc_id, coalesce(len(ls), 0)::BIGINT AS n_lines, coalesce(len(gone), 0)::BIGINT AS n_dropped,
  sha256(CASE WHEN text IS NULL THEN '' WHEN gone IS NULL THEN text ELSE array_to_string(list_transform(list_filter(range(1, len(ls) + 1), lambda i: NOT list_contains(gone, i)), lambda i: ls[i]), chr(10)) END) AS kept_sha256
FROM raw r LEFT JOIN per ON r.doc_id = per.doc_id
"""
