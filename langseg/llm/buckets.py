"""Packing into optimal length buckets.

Texts are cut into pieces of at most `LONGEST` tokens. The histogram of all
pieces' lengths has at most that many entries, whatever the corpus; dynamic
programming over it chooses the `N_BUCKETS` upper bounds that need the least
padding in all. Inside a bucket pieces are numbered through and form batches whose padded size
stays within the token budget.

Tokens are white-space words unless a column of lengths is named.

Defined cases: a null or blank text is one piece of no tokens, in the smallest bucket;
repeated rows are packed each; an empty table gives an empty result. Numbers within a bucket
come from parts, dealt by the hash of id, text and piece, and the parts' sums, so that no bucket has to fit a task.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from langseg.llm.common import cut, map_texts, stored

LONGEST = 2048
N_BUCKETS = 8
BUDGET = 65_536
PER_PART = 4_000


def best_bounds(lengths: list[int], counts: list[int], k: int = N_BUCKETS) -> tuple[list[int], int]:
    """The at most k upper bounds, each a length that occurs, that cover all lengths with the least padding; and that padding."""
    if not lengths:
        return [], 0
    order = np.argsort(lengths)
    x, c = np.array(lengths, np.int64)[order], np.array(counts, np.int64)[order]
    n, below, tokens = len(x), np.concatenate([[0], np.cumsum(c)]), np.concatenate([[0], np.cumsum(c * x)])
    k = min(k, n)
    cost = np.full(n + 1, np.iinfo(np.int64).max // 4)
    cost[0] = 0
    back = np.zeros((k + 1, n + 1), np.int64)
    best = []
    for step in range(1, k + 1):
        new = np.full_like(cost, np.iinfo(np.int64).max // 4)
        for j in range(1, n + 1):
            pad = cost[:j] + x[j - 1] * (below[j] - below[:j]) - (tokens[j] - tokens[:j])
            back[step, j] = i = int(pad.argmin())
            new[j] = pad[i]
        cost = new
        best.append(int(cost[n]))
    step = int(np.argmin(best)) + 1  # the fewest buckets among equals
    padding, j, bounds = best[step - 1], n, []
    while j:
        bounds.append(int(x[j - 1]))
        j, step = int(back[step, j]), step - 1
    return bounds[::-1], padding


def pieces(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", longest: int = LONGEST, with_text: bool = False, lengths: str | None = None) -> DataFrame:
    """(doc_id, th, piece, start, n_tokens[, words]): texts cut every `longest` words; th is the whole text's hash.

    lengths names a column of token counts: pieces then follow from it alone, and texts aren't read.
    """
    if lengths is not None:
        n = F.greatest(F.coalesce(F.col(lengths), F.lit(0)), F.lit(0)).cast("long")
        last = F.greatest(F.ceil(n / longest).cast("int") - 1, F.lit(0))
        cut_up = docs.select(F.col(doc_id).alias("doc_id"), F.xxhash64(n).alias("th"), n.alias("n"), F.explode(F.sequence(F.lit(0), last)).alias("piece"))
        start = F.col("piece").cast("long") * longest
        return cut_up.select("doc_id", "th", "piece", start.alias("start"), F.least(F.col("n") - start, F.lit(longest)).alias("n_tokens"))

    def rows(t: str) -> list[tuple]:
        words = t.encode("utf-8", "replace").split()
        starts = range(0, len(words), longest) or [0]
        return [(i, s, len(w := words[s : s + longest]), *([b" ".join(w).decode("utf-8")] if with_text else [])) for i, s in enumerate(starts)]

    base = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), F.xxhash64(F.col(text)).alias("th"))
    p = map_texts(base, ["doc_id", "th"], "text", "piece int, start long, n_tokens long" + ", words string" * with_text, rows)
    return stored(p, "pieces") if with_text else cut(p)


def batches(cut_pieces: DataFrame, n_buckets: int = N_BUCKETS, budget: int = BUDGET) -> DataFrame:
    """cut_pieces (doc_id, th, piece, n_tokens, ...) with bucket_len, batch, slot and padding.

    A piece's place follows from its id, its text and the other pieces, not from how the table is
    partitioned; pieces that are alike in both may swap places.
    """
    hist = cut_pieces.groupBy("n_tokens").agg(F.count("*").alias("c")).collect()  # an entry for each length up to the longest
    bounds, _ = best_bounds([r[0] for r in hist], [r[1] for r in hist], n_buckets)
    n = sum(r[1] for r in hist)
    upper = F.element_at(F.filter(F.array(*[F.lit(b).cast("long") for b in bounds or [0]]), lambda b: b >= F.col("n_tokens")), 1)
    keyed = cut_pieces.withColumns({"bucket_len": upper, "__part": F.pmod(F.xxhash64("doc_id", "th", "piece"), F.lit(max(1, -(-n // PER_PART))))})
    inside = F.row_number().over(W.partitionBy("bucket_len", "__part").orderBy(F.col("doc_id").asc_nulls_first(), "th", "piece")) - 1
    before = W.partitionBy("__b").orderBy("__p").rowsBetween(W.unboundedPreceding, -1)
    parts = keyed.groupBy(F.col("bucket_len").alias("__b"), F.col("__part").alias("__p")).agg(F.count("*").alias("c")).select("__b", "__p", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("__base"))
    numbered = keyed.withColumn("__in", inside).join(parts, (F.col("bucket_len") == F.col("__b")) & (F.col("__part") == F.col("__p"))).withColumn("__n", F.col("__base") + F.col("__in"))
    per = F.greatest(F.lit(1).cast("long"), F.floor(F.lit(budget) / F.greatest("bucket_len", F.lit(1))).cast("long"))
    return numbered.select(*[c for c in cut_pieces.columns if c != "th"], "bucket_len", F.floor(F.col("__n") / per).cast("long").alias("batch"), (F.col("__n") % per).cast("long").alias("slot"), (F.col("bucket_len") - F.col("n_tokens")).alias("padding"))


def packed(docs: DataFrame, with_text: bool = False, longest: int = LONGEST, n_buckets: int = N_BUCKETS, budget: int = BUDGET, lengths: str | None = None) -> DataFrame:
    """One row per piece of every text: doc_id, piece, start, n_tokens[, words], bucket_len, batch, slot, padding; (bucket_len, batch, slot) is a piece's place."""
    return batches(pieces(docs, longest=longest, with_text=with_text, lengths=lengths), n_buckets, budget)
