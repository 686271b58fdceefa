"""Mixing sources to target weights by blocks.

The words of each source, text after text, are packed into blocks of fixed
length. The mix has as many slots as the targets have blocks; slots are cut
into output shards of `SLOTS_PER_SHARD`. Each shard draws how many of its slots go to each source from a
multinomial whose weights are what the sources still have to give, so that
totals arrive at the targets (the last shard takes what is left). More than `FAN`
shards are drawn in levels, a group of `FAN` first and then its members, so that the driver
never holds more than `FAN` draws. A source's
slots are numbered through; slot k is read in pass k // n through
its n blocks, at a pseudorandom permutation of k % n that is different for every pass.
Slots and blocks meet in a join on source and block index.

A source's target is its weight's share of all words, at most `MOST_PASSES` times
its own words; what exceeds that is shared again by weight among the others.
With at most that many passes no text is taken more often.

Defined cases: null text has no words and nothing is taken of it; null source is
a source of its own, last in order; repeated rows are texts of their own; an
empty table gives an empty result; docs' other columns may have any names but
those that begin with two underscores. Sources are a bounded list (`MOST_SOURCES`,
checked): their weights are given one by one.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from langseg.llm.common import cut, in_arrow, map_texts

WEIGHTS = (5, 2, 1)
MOST_PASSES = 3
BLOCK = 64
SLOTS_PER_SHARD = 4096
FAN = 512
MOST_SOURCES = 10_000
SEED = 42
PER_BUCKET = 4_000


def targets(sizes: list[int], weights: list[float], most: float = MOST_PASSES) -> list[float]:
    """What each source gives of the sum of sizes: shared by weight, at most `most` times its size, excess shared again."""
    total, out = float(sum(sizes)), [0.0] * len(sizes)
    open_, left = [i for i in range(len(sizes))], total
    while open_:
        w = sum(weights[i] for i in open_)
        over = [i for i in open_ if left * weights[i] / w > most * sizes[i]]
        if not over:
            for i in open_:
                out[i] = left * weights[i] / w
            break
        for i in over:
            out[i] = float(most * sizes[i])
        left -= sum(out[i] for i in over)
        open_ = [i for i in open_ if i not in set(over)]
    return out


def multinomial_plan(slots: list[int], per: int = SLOTS_PER_SHARD, seed: int | list[int] = SEED) -> np.ndarray:
    """counts[part, source] of parts of `per` slots; columns add up to slots."""
    rest = np.array(slots, np.int64)
    rng, out = np.random.default_rng(seed), []
    while (left := int(rest.sum())) > 0:
        if left <= per:
            counts = rest.copy()
        else:
            counts, m = np.zeros_like(rest), per
            while m:
                free = rest - counts
                counts += np.minimum(rng.multinomial(m, free / free.sum()), free)
                m = per - int(counts.sum())
        out.append(counts)
        rest = rest - counts
    return np.array(out, np.int64).reshape(len(out), len(slots))


_PART = "shard long, counts array<long>, first array<long>"


def dealt(parts: list[tuple[int, np.ndarray, np.ndarray]], per: int, seed: int) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """(shard, counts, first) of the parts of `per` slots that each part is cut into: its first shard, its slots of each source and the number of the first of them."""
    out = []
    for shard, counts, first in parts:
        plan = multinomial_plan(counts, per, [seed, per, shard])
        out += [(shard + i * (per // SLOTS_PER_SHARD), c, f) for i, (c, f) in enumerate(zip(plan, np.cumsum(plan, axis=0) - plan + first))]
    return out


def shards(spark: SparkSession, slots: list[int], seed: int = SEED) -> DataFrame:
    """(shard, counts, first) for every output shard."""
    total, levels = sum(slots), [SLOTS_PER_SHARD]
    while total > levels[-1] * FAN:
        levels.append(levels[-1] * FAN)
    top = dealt([(0, np.array(slots, np.int64), np.zeros(len(slots), np.int64))], levels.pop(), seed)
    parts = spark.createDataFrame([(i, c.tolist(), f.tolist()) for i, c, f in top], _PART)
    spread = max(1, min(2000, -(-total // 100_000)))
    while levels:
        per = levels.pop()

        def cut_up(batches, per=per):
            for b in batches:
                for row in zip(*(c.to_pylist() for c in b.columns)):
                    for i, c, f in dealt([(row[0], np.array(row[1], np.int64), np.array(row[2], np.int64))], per, seed):
                        yield pa.RecordBatch.from_pydict({"shard": [i], "counts": [c], "first": [f]}, schema=b.schema)

        parts = in_arrow(parts.repartition(spread, "shard"), cut_up, _PART)
    return parts.repartition(spread, "shard")


def permuted(k: np.ndarray, n: int, key: np.ndarray) -> np.ndarray:
    """A pseudorandom permutation of 0..n-1 (another for each key) at k: a four-round Feistel network, walked until the value is below n."""
    half = max(1, (max(n - 1, 1).bit_length() + 1) // 2)
    mask = np.uint64((1 << half) - 1)
    shift = np.uint64(half)

    def rounds(x: np.ndarray, key: np.ndarray) -> np.ndarray:
        left, right = x >> shift, x & mask
        for r in range(4):
            f = (right + key + np.uint64(r + 1)) * np.uint64(0x9E3779B97F4A7C15)
            f = (f ^ (f >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
            left, right = right, left ^ ((f ^ (f >> np.uint64(32))) & mask)
        return (left << shift) | right

    x, key = k.astype(np.uint64), key.astype(np.uint64)
    x = rounds(x, key)
    while (out := np.nonzero(x >= n)[0]).size:
        x[out] = rounds(x[out], key[out])
    return x.astype(np.int64)


def sized(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """(doc_id, source, row_key, size, row, start): word counts, and where each text begins in its source's words."""
    base = docs.select(F.col(doc_id).alias("doc_id"), F.col(source).cast("string").alias("source"), F.xxhash64(F.col(text), F.col(source)).alias("row_key"), F.col(text).alias("text"))
    s = cut(map_texts(base, ["doc_id", "source", "row_key"], "text", "size long", lambda t: [(len(t.encode("utf-8", "replace").split()),)]).withColumn("row", F.monotonically_increasing_id()))
    k = max(1, -(-s.count() // PER_BUCKET))
    s = s.withColumn("part", F.pmod(F.xxhash64("doc_id", "row_key"), F.lit(k)))
    order = [F.col("doc_id").asc_nulls_last(), F.col("row_key"), F.col("row")]
    before = (-(1 << 63), -1)
    inside = F.coalesce(F.sum("size").over(W.partitionBy("source", "part").orderBy(*order).rowsBetween(*before)), F.lit(0))
    # a row for each source and part
    parts = s.groupBy("source", "part").agg(F.sum("size").alias("t")).select(F.col("source").alias("s"), F.col("part").alias("p"), F.coalesce(F.sum("t").over(W.partitionBy("source").orderBy("part").rowsBetween(*before)), F.lit(0)).alias("base"))
    return s.withColumn("inside", inside).join(parts, F.col("source").eqNullSafe(F.col("s")) & (F.col("part") == F.col("p"))).select("doc_id", "source", "row_key", "size", "row", (F.col("base") + F.col("inside")).alias("start"))


def mix(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source", weights: tuple[float, ...] = WEIGHTS, block: int = BLOCK, seed: int = SEED) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Three tables: texts (sized, with source_ix), sources (source, source_ix, source_size, target), draws (row, doc_id, row_key, pass, shard, slot, skip, n: n words from word skip on)."""
    spark = docs.sparkSession
    rows = cut(sized(docs, doc_id, text, source))
    per = rows.groupBy("source").agg(F.sum("size").alias("n")).limit(MOST_SOURCES + 1).collect()
    if len(per) > MOST_SOURCES:
        raise ValueError(f"more than {MOST_SOURCES} sources")
    per.sort(key=lambda r: (r[0] is None, r[0] or ""))  # Python orders strings by code point
    sizes = [int(r["n"]) for r in per]
    goal = targets(sizes, [weights[i % len(weights)] for i in range(len(per))])
    n_blocks = [-(-n // block) for n in sizes]
    slots = [min(round(g / n * b), MOST_PASSES * b) if n else 0 for g, n, b in zip(goal, sizes, n_blocks)]
    seed_ = np.uint64(seed)

    def expand(batches):
        for b in batches:
            for shard, counts, first in zip(*(c.to_pylist() for c in b.columns)):
                cols: list[list[np.ndarray]] = [[], [], [], []]
                for ix, (c, f) in enumerate(zip(counts, first)):
                    if not c:
                        continue
                    k, n = np.arange(f, f + c, dtype=np.int64), n_blocks[ix]
                    turn = k // n
                    with np.errstate(over="ignore"):
                        key = (np.uint64(ix + 1) * np.uint64(1_000_003) + turn.astype(np.uint64)) * np.uint64(1_000_033) + seed_
                        where = permuted(k % n, n, key)
                    for col, v in zip(cols, (np.full(c, ix, np.int32), k, turn.astype(np.int32), where)):
                        col.append(v)
                if cols[0]:
                    ix, k, turn, where = map(np.concatenate, cols)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(k), shard, np.int64)), *map(pa.array, (ix, k, turn, where))], names=["shard", "source_ix", "slot", "pass", "block"])

    drawn = in_arrow(shards(spark, slots, seed), expand, "shard long, source_ix int, slot long, pass int, block long")
    sources = spark.createDataFrame(pd.DataFrame({"source": pd.Series([r[0] for r in per], dtype=object), "source_ix": np.arange(len(per), dtype=np.int32), "source_size": sizes, "target": goal}), "source string, source_ix int, source_size long, target double")
    texts = rows.join(F.broadcast(sources), rows["source"].eqNullSafe(sources["source"])).drop(sources["source"])
    held = texts.filter("size > 0").select("row", "doc_id", "row_key", "source_ix", "start", "size", F.explode(F.sequence(F.floor(F.col("start") / block), F.floor((F.col("start") + F.col("size") - 1) / block))).alias("block"))
    lo, hi = F.greatest(F.col("start"), F.col("block") * block), F.least(F.col("start") + F.col("size"), (F.col("block") + 1) * block)
    held = held.select("row", "doc_id", "row_key", "source_ix", "block", (lo - F.col("start")).alias("skip"), (hi - lo).alias("n"))
    # both sides grow with the corpus; the planner can't know what a drawn plan row expands to, so neither is to be broadcast
    return texts, sources, held.hint("merge").join(drawn, ["source_ix", "block"])


def taken(docs: DataFrame, **options) -> DataFrame:
    """One row per row of docs: doc_id, size, source_size, target, taken."""
    texts, _, draws = mix(docs, **options)
    per = draws.groupBy(F.col("row").alias("r")).agg(F.sum("n").alias("w"))
    return texts.join(per, F.col("row") == F.col("r"), "left").select("doc_id", "size", "source_size", "target", F.coalesce("w", F.lit(0)).cast("long").alias("taken"))


def mixed(docs: DataFrame, **options) -> DataFrame:
    """The mix itself with docs' columns: for each text and pass a row of the words taken, in their order; a text that is taken whole keeps its form."""
    texts, _, draws = mix(docs, **options)
    spans = draws.groupBy("row", "doc_id", "row_key", "pass").agg(F.array_sort(F.collect_list(F.struct("skip", "n"))).alias("__spans"))
    spans = spans.select(F.col("doc_id").alias("__id"), F.col("row_key").alias("__key"), "__spans")
    columns = docs.columns
    keyed = docs.withColumn("__row_key", F.xxhash64("text", "source")).dropDuplicates(["doc_id", "__row_key"])
    both = keyed.join(spans, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__row_key") == F.col("__key"))).drop("__row_key", "__id", "__key")

    def cut_out(batches):
        for b in batches:
            texts_ = []
            for t, spans_ in zip(b.column("text").to_pylist(), b.column("__spans").to_pylist()):
                data = t.encode("utf-8", "replace")
                words = data.split()
                whole = sum(s["n"] for s in spans_) == len(words)
                texts_.append(t if whole else b" ".join(w for s in spans_ for w in words[s["skip"] : s["skip"] + s["n"]]).decode("utf-8"))
            yield pa.RecordBatch.from_arrays([pa.array(texts_, b.schema.field(c).type) if c == "text" else pa.array([None if x is None else len(x) for x in texts_], b.schema.field(c).type) if c == "n_chars" else b.column(c) for c in columns], names=columns)

    return in_arrow(both, cut_out, docs.schema)
