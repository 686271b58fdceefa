"""Personal data by patterns, and sanitisation of the terms that reveal it.

Patterns find the protected entities: e-mail addresses, IP addresses, payment
cards and telephone numbers. A term is a word of letters outside them. Counts
are of whole texts: df(entity, term) texts hold both. How much of an entity's
information log2(N / df(entity)) a term gives away is its smoothed
PMI(entity; term) = log2(P(entity | term) / P(entity)), where P(entity) =
df(entity) / N and P(entity | term) = (df(entity, term) + s * P(entity)) /
(df(term) + s): a term counts as seen in s = `SMOOTHING` more texts, which hold
the entity as often as any text does. So an entity of a single text is covered
too, and a term needs no least number of texts. Terms that give away
`DISCLOSURE` or more are removed wherever they stand in the texts that hold the
entity. In texts without the entity nothing is there to be given away.

Entities that stand in the same texts have the same counts with every term and
are treated as one. Terms too frequent to reach the threshold by any entity of
their text are left out before counting, which loses none.

Defined cases: null text is empty; a text without entities has no spans at all;
repeated rows count as texts of their own; an empty table gives an empty result.
Matches that fail their check are dropped and not retried.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from langseg.llm.common import in_arrow, map_texts, schema_of, stored

DISCLOSURE = 0.85
#: Texts by which a term's count is smoothed.
SMOOTHING = 1.0
#: Patterns of the four kinds: fixed values.
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
KINDS = ("email", "ip", "card", "phone")
#: A match never begins inside a run of digits: saying so keeps long runs linear.
_IP_RUN = re.compile("(?<![0-9])" + IP.pattern)
_DIGITS = re.compile(r"[0-9]")
_TERM = re.compile(r"[^\W\d_]{3,}")
#: What a kind's entities and disclosing terms are replaced by.
CLASSES = {"email": "[email]", "ip": "[ip]", "card": "[card]", "phone": "[phone]", "term": "[term]"}


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (d * 2 - 9 if d > 4 else d * 2)
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches of EMAIL. Runs of address characters without @ are stepped over whole, which keeps long runs linear."""
    at = text.find("@")
    done = 0
    while at >= 0:
        start = at
        while start > done and (c := text[start - 1]) < "\x80" and (c.isalnum() or c in "._%+-"):
            start -= 1
        if start < at and (m := EMAIL.match(text, start)):
            yield m.span()
            done = m.end()
        else:
            done = max(done, at + 1)
        at = text.find("@", max(done, at + 1))


def entities(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) by kind and then start; offsets in code points, end exclusive."""
    found = [("email", *s) for s in _emails(text)] if "@" in text else []
    if _DIGITS.search(text):
        found += [("ip", *m.span()) for m in _IP_RUN.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m.group().split("."))]
        for m in CARD.finditer(text):
            if m.end() - m.start() >= 13 and 13 <= len(d := re.sub(r"[^0-9]", "", m.group())) <= 19 and luhn(d):
                found.append(("card", *m.span()))
        if "+" in text:
            found += [("phone", *m.span()) for m in PHONE.finditer(text) if 9 <= sum(c.isdigit() for c in m.group()) <= 15]
    return found


def terms_of(text: str, taken: list[tuple[int, int]]) -> Iterator[tuple[str, int, int]]:
    """(term, start, end) of a text's terms outside every taken span, in order."""
    spans, i, reach = sorted(taken), 0, 0
    for m in _TERM.finditer(text):
        a, b = m.span()
        while i < len(spans) and spans[i][0] < b:
            reach = max(reach, spans[i][1])
            i += 1
        if reach <= a:
            yield m.group().lower(), a, b


def entity_key(kind: str, text: str) -> str:
    """An entity's name that doesn't hold it: a digest."""
    value = text.lower() if kind == "email" else re.sub(r"[^0-9.]", "", text)
    return hashlib.blake2b(f"{kind}:{value}".encode("utf-8", "replace"), digest_size=12).hexdigest()


def detected(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: doc_id, row (a number of its own), base spans, the entities, and the text where it has any."""
    def rows(t: str) -> list[tuple]:
        spans = entities(t)
        return [([{"kind": k, "start": a, "stop": b} for k, a, b in spans], sorted({entity_key(k, t[a:b]) for k, a, b in spans}), t if spans else None)]

    found = map_texts(docs, [doc_id], text, f"{_SPANS}, entities array<string>, held string", rows)
    return stored(found.withColumn("row", F.monotonically_increasing_id()), "entities")


_SPANS = "spans array<struct<kind:string,start:int,stop:int>>"


def row_terms(found: DataFrame) -> DataFrame:
    """(row, term): the different terms of each row with entities."""
    def pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at, terms = [], []
            for i, (spans, t) in enumerate(zip(b.column(1).to_pylist(), b.column(2).to_pylist())):
                new = {w for w, _, _ in terms_of(t, [(s["start"], s["stop"]) for s in spans])}
                at += [i] * len(new)
                terms += new
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at, pa.int32())), pa.array(terms, pa.string())], names=["row", "term"])

    return in_arrow(found.filter("held IS NOT NULL").select("row", "spans", "held"), pairs, "row long, term string")


def term_frequencies(docs: DataFrame, text: str = "text", most_held: int = 200_000) -> DataFrame:
    """(term, df) over all texts. Tasks add up what they have seen and hand it on whenever they hold most_held terms."""
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter[str] = Counter()

        def out() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(held), pa.string()), pa.array(list(held.values()), pa.int64())], names=["term", "c"])

        for b in batches:
            for t in b.column(0):
                held.update({w.lower() for w in set(_TERM.findall(t.as_py() or ""))})
                if len(held) > most_held:
                    yield out()
                    held.clear()
        yield out()

    return in_arrow(docs.select(text), count, "term string, c long").groupBy("term").agg(F.sum("c").alias("df"))


def together(found: DataFrame, frequencies: DataFrame, n: int, disclosure: float = DISCLOSURE) -> DataFrame:
    """(row, entity, df_entity, term, df_term): entities and terms of one text that might reach the threshold; of entities with the same texts one."""
    held = found.select("row", F.explode("entities").alias("entity"))
    per = held.groupBy("entity").agg(F.count("*").alias("df_entity"), F.bit_xor(F.xxhash64("row")).alias("a"), F.bit_xor(F.xxhash64("row", F.lit(1))).alias("b"))
    one = per.groupBy("df_entity", "a", "b").agg(F.min("entity").alias("entity")).filter(F.col("df_entity") < n).select("entity", "df_entity")
    held = stored(held.join(one, "entity"), "entity-texts")
    p = F.col("most") / F.lit(float(n))
    # df(entity, term) is df(entity) at most: what df(term) may be then, and a little for rounding
    bound = (F.col("most") + SMOOTHING * p) * F.pow(p, disclosure - 1) * 1.000001 - SMOOTHING
    most = held.groupBy("row").agg(F.max("df_entity").alias("most")).select("row", bound.alias("most_df"))
    terms = row_terms(found).join(most, "row").join(frequencies.withColumnRenamed("df", "df_term"), "term").filter("df_term <= most_df")
    return stored(terms.select("row", "term", "df_term").join(held, "row"), "entity-terms")


def disclosing(both: DataFrame, n: int, disclosure: float = DISCLOSURE) -> DataFrame:
    """(entity, term, pmi, information): the pairs that exceed the threshold."""
    m = both.groupBy("entity", "term").agg(F.count("*").alias("df_both"), F.first("df_entity").alias("df_entity"), F.first("df_term").alias("df_term"))
    p = F.col("df_entity") / F.lit(float(n))
    m = m.withColumn("pmi", F.log2((F.col("df_both") + SMOOTHING * p) / (F.col("df_term") + SMOOTHING) / p)).withColumn("information", -F.log2(p))
    return m.filter(F.col("pmi") >= disclosure * F.col("information")).select("entity", "term", "pmi", "information")


def sanitised_spans(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: doc_id, spans (base), terms (the method's spans)."""
    found = detected(docs, doc_id, text)
    n = found.count()
    both = together(found, term_frequencies(docs, text), n)
    marked = both.join(disclosing(both, n).select("entity", "term"), ["entity", "term"]).groupBy(F.col("row").alias("r")).agg(F.collect_set("term").alias("marked"))
    schema = schema_of(found, [doc_id], f"{_SPANS}, terms array<struct<start:int,stop:int>>")

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))
        for b in batches:
            out = []
            for spans, t, terms in zip(*(b.column(k).to_pylist() for k in (1, 2, 3))):
                terms = set(terms or ())
                out.append([{"start": x, "stop": y} for w, x, y in terms_of(t, [(s["start"], s["stop"]) for s in spans]) if w in terms] if terms else [])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(out, kind)], names=schema.names)

    return in_arrow(found.join(marked, F.col("row") == F.col("r"), "left").select(doc_id, "spans", "held", "marked"), place, schema)


def redact(text: str, spans: list[tuple[str, int, int]]) -> str:
    """text with every span replaced by its class; of spans that overlap, the one that begins first, then the longer."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], CLASSES[kind]]
            at = b
    return "".join([*out, text[at:]])


def sanitised(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, text): one row per row of docs, personal data and disclosing terms replaced by their classes; texts without any stay as they are, null texts become empty."""
    at = F.monotonically_increasing_id()
    held = stored(docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text")), "to-sanitise").withColumn("__at", at)
    spans = sanitised_spans(held, "__at", "text").select(F.col("__at").alias("__of"), "spans", "terms")
    both = held.join(spans, F.col("__at") == F.col("__of")).select("doc_id", "text", "spans", "terms")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [redact(t, [(s["kind"], s["start"], s["stop"]) for s in spans or ()] + [("term", s["start"], s["stop"]) for s in terms or ()]) for t, spans, terms in zip(*(b.column(k).to_pylist() for k in (1, 2, 3)))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.string())], names=["doc_id", "text"])

    return in_arrow(both, write, schema_of(both, ["doc_id"], "text string"))


def disclosures(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of docs: counts by kind, base_sha256 and all spans."""
    s = sanitised_spans(docs, doc_id, text)
    line = lambda k, x: F.concat(k, F.lit(":"), x["start"].cast("string"), F.lit(":"), x["stop"].cast("string"))
    base = F.transform("spans", lambda x: line(x["kind"], x))
    terms = F.transform("terms", lambda x: line(F.lit("term"), x))
    count = lambda kind: F.size(F.filter("spans", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return s.select(doc_id, *map(count, KINDS), F.sha2(F.array_join(base, ","), 256).alias("base_sha256"), F.array_join(F.concat(base, terms), ",").alias("spans"))
