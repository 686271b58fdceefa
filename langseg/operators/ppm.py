"""Prediction by partial matching as relations: counts, cost tables, costs of characters.

Costs are whole micro-bits, so that sums don't depend on their order. A character at
position pos has the contexts of 0 to min(pos, max_context) characters before
it. Its cost at order k is the hit's where the model has it, otherwise the escape
of a known context (nothing for an unknown one) and the cost at order k - 1; below
order 0 all characters of the alphabet cost the same.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAX_CONTEXT = 5


def mbits(x: Column) -> Column:
    return F.round(F.lit(1e6) * F.log2(x)).cast("long")


BLOCK = 128


def blocks(texts: DataFrame, *keep: str, before: int = 0, after: int = 0) -> DataFrame:
    """(keep, first, lead, piece, j): a row for each character, inside a short piece of its text.

    Reaching a place in a string takes time in proportion to its offset, so long texts are first cut into pieces of
    BLOCK characters with `before` characters ahead and `after` behind. The character is the (lead + j)-th of piece, from 1,
    and stands at offset first + j - 1 of the text.
    """
    n = F.length("text")
    b = texts.filter(n >= 1).select(*keep, "text", n.alias("n"), F.explode(F.sequence(F.lit(0), F.floor((n - 1) / BLOCK).cast("int"))).alias("i"))
    first = F.col("i") * BLOCK
    lead = F.least(first, F.lit(before))
    b = b.select(*keep, first.alias("first"), lead.alias("lead"), F.substring(F.col("text"), first - lead + 1, lead + (BLOCK + after)).alias("piece"), F.least(F.col("n") - first, F.lit(BLOCK)).alias("size"))
    return b.select(*keep, "first", "lead", "piece", F.explode(F.sequence(F.lit(1), F.col("size"))).alias("j"))


def contexts(texts: DataFrame, *keep: str, max_context: int = MAX_CONTEXT) -> DataFrame:
    """(keep, pos, k, ctx, ch): every character with its contexts."""
    p = blocks(texts, *keep, before=max_context).withColumn("pos", F.col("first") + F.col("j") - 1)
    o = p.select(*keep, "piece", "pos", (F.col("lead") + F.col("j")).alias("q"), F.explode(F.sequence(F.lit(0), F.least(F.lit(max_context), F.col("pos")))).alias("k"))
    return o.select(*keep, "pos", "k", F.substring(F.col("piece"), F.col("q") - F.col("k"), F.col("k")).alias("ctx"), F.substring(F.col("piece"), F.col("q"), F.lit(1)).alias("ch"))


def count_ngrams(train: DataFrame, max_context: int = MAX_CONTEXT) -> DataFrame:
    """(lang, fold, k, ctx, ch, n)."""
    return contexts(train, "lang", "fold", max_context=max_context).groupBy("lang", "fold", "k", "ctx", "ch").agg(F.count("*").alias("n"))


def context_stats(counts: DataFrame) -> DataFrame:
    """(lang, fold, k, ctx, total, types)."""
    return counts.groupBy("lang", "fold", "k", "ctx").agg(F.sum("n").alias("total"), F.count("*").alias("types"))


#: Escape schemes: cost arguments of a hit and of an escape, in n, total and types.
SCHEMES = {
    "C": ("(total + types) / n", "(total + types) / types"),
    "A": ("(total + 1) / n", "CAST(total + 1 AS DOUBLE)"),
    "D": ("2 * total / (2 * n - 1)", "2 * total / types"),
}


def cost_tables(counts: DataFrame, escape: str = "C") -> tuple[DataFrame, DataFrame]:
    """hits (lang, fold, k, ctx, ch, mb) and escapes (lang, fold, k, ctx, mb)."""
    stats = context_stats(counts)
    hit, esc = SCHEMES[escape]
    key = ["lang", "fold", "k", "ctx"]
    return counts.join(stats, key).select(*key, "ch", mbits(F.expr(hit)).alias("mb")), stats.select(*key, mbits(F.expr(esc)).alias("mb"))


def alphabet_size(parts: DataFrame) -> DataFrame:
    """(a): different characters of all samples, and one for any other."""
    return parts.select(F.explode(F.split("text", "")).alias("ch")).filter("ch <> ''").agg((F.count_distinct("ch") + 1).alias("a"))


def char_costs(texts: DataFrame, hits: DataFrame, escapes: DataFrame, alphabet: DataFrame, langs: DataFrame, max_context: int = MAX_CONTEXT) -> DataFrame:
    """(doc_id, pos, lang, c0..cm): the cost of each character for each number of context characters that its segment allows.

    texts: doc_id, text, and fold, the held-out fold whose model is to be used.
    The cost tables are those of small samples and are broadcast by the planner.
    """
    x = contexts(texts, "doc_id", "fold", max_context=max_context).crossJoin(F.broadcast(langs.select("lang")))
    key = ["lang", "fold", "k", "ctx"]
    found = x.join(hits.withColumnRenamed("mb", "hit"), [*key, "ch"], "left").join(escapes.withColumnRenamed("mb", "esc"), key, "left")
    base = alphabet.select(mbits(F.col("a")).alias("base"))
    ladder = found.groupBy("doc_id", "pos", "lang").agg(F.array_sort(F.collect_list(F.struct("k", "hit", F.coalesce("esc", F.lit(0)).alias("esc")))).alias("o")).crossJoin(F.broadcast(base))
    # from order 0 upwards: a hit starts anew, a miss adds its escape to what the shorter context costs
    step = lambda a, x: F.coalesce(x["hit"], a + x["esc"])
    ages = [F.aggregate(F.slice("o", 1, a + 1), F.col("base"), step).alias(f"c{a}") for a in range(max_context + 1)]
    return ladder.select("doc_id", "pos", "lang", *ages)


def code_length(costs: DataFrame, max_context: int = MAX_CONTEXT) -> DataFrame:
    """(doc_id, lang, mb)."""
    return costs.groupBy("doc_id", "lang").agg(F.sum(f"c{max_context}").alias("mb"))


def interpolated_bits(texts: DataFrame, counts: DataFrame, alphabet: DataFrame, langs: DataFrame, max_context: int = MAX_CONTEXT) -> DataFrame:
    """(doc_id, lang, mb) under interpolation of all orders instead of escapes."""
    stats = context_stats(counts)
    key = ["lang", "fold", "k", "ctx"]
    x = contexts(texts, "doc_id", "fold", max_context=max_context).crossJoin(F.broadcast(langs.select("lang")))
    found = x.join(stats, key, "left").join(counts, [*key, "ch"], "left")
    orders = found.groupBy("doc_id", "pos", "lang").agg(F.array_sort(F.collect_list(F.struct("k", F.coalesce("n", F.lit(0)).alias("n"), "total", "types"))).alias("o")).crossJoin(F.broadcast(alphabet))
    p = F.aggregate("o", F.lit(1.0) / F.col("a"), lambda acc, o: F.when(o["total"].isNull(), acc).otherwise((o["n"] + o["types"] * acc) / (o["total"] + o["types"])))
    return orders.select("doc_id", "lang", F.round(F.lit(-1e6) * F.log2(p)).cast("long").alias("mb")).groupBy("doc_id", "lang").agg(F.sum("mb").alias("mb"))


def excluding_bits(texts: DataFrame, counts: DataFrame, alphabet: DataFrame, langs: DataFrame, max_context: int = MAX_CONTEXT) -> DataFrame:
    """(doc_id, lang, mb) where symbols that a longer context has ruled out are left out of the shorter ones' counts."""
    succ = counts.groupBy("lang", "fold", "k", "ctx").agg(F.array_sort(F.collect_list(F.struct("ch", "n"))).alias("m"))
    x = contexts(texts, "doc_id", "fold", max_context=max_context).crossJoin(F.broadcast(langs.select("lang")))
    found = x.join(succ, ["lang", "fold", "k", "ctx"], "left").groupBy("doc_id", "pos", "lang", "ch").agg(F.reverse(F.array_sort(F.collect_list(F.struct("k", "m")))).alias("o")).crossJoin(F.broadcast(alphabet))
    # from the longest context down: bits so far, symbols ruled out, and whether the character has been met
    start = F.struct(F.lit(0.0).alias("bits"), F.array().cast("array<string>").alias("out"), F.lit(False).alias("done"))

    def step(s: Column, o: Column) -> Column:
        left = F.map_filter(F.map_from_entries(o["m"]), lambda c, _: ~F.array_contains(s["out"], c))
        total = F.aggregate(F.map_values(left), F.lit(0).cast("long"), lambda a, v: a + v)
        types = F.size(left)
        hit = F.element_at(left, F.col("ch"))
        end = F.struct((s["bits"] + F.log2((total + types) / hit)).alias("bits"), s["out"].alias("out"), F.lit(True).alias("done"))
        miss = F.struct((s["bits"] + F.log2((total + types) / types)).alias("bits"), F.array_union(s["out"], F.map_keys(left)).alias("out"), F.lit(False).alias("done"))
        return F.when(s["done"] | o["m"].isNull() | (types == 0), s).when(hit.isNotNull(), end).otherwise(miss)

    last = F.aggregate("o", start, step)
    bits = last["bits"] + F.when(last["done"], 0.0).otherwise(F.log2(F.greatest(F.col("a") - F.size(last["out"]), F.lit(1))))
    return found.select("doc_id", "lang", F.round(bits * 1e6).cast("long").alias("mb")).groupBy("doc_id", "lang").agg(F.sum("mb").alias("mb"))
