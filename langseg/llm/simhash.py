"""Near duplicates by SimHash, found through pivot distance tables.

Fingerprints are linked when they differ in at most `max_bits` bits. Each
distinct fingerprint gets a row of a distance table: its Hamming distances to
sixteen fixed reference fingerprints (pivots). By the triangle inequality two
linked fingerprints differ by at most `max_bits` in every coordinate, so a pair
is discarded as soon as its largest coordinate difference exceeds that; pairs
that survive are verified on the fingerprints themselves.

Pairs are only looked for among fingerprints that agree on all but `max_bits`
of the blocks which the 64 bits are cut into: a difference of `max_bits` bits
touches no more blocks than that, so no link is lost. The number of blocks
follows the number of fingerprints and keeps chance meetings per fingerprint
bounded. A dense cloud of near copies does not become all its pairs: members
of a bucket are first linked to the bucket's smallest fingerprint, and the
second search takes only pairs that are not yet in one component.

Defined cases: null or blank text has fingerprint zero and is linked like any
other; rows with a null id take part, but are never a component's name (a
component with no id at all has a null name); repeated rows are equal copies;
an empty table gives an empty result.

Few bits don't find all texts of a given shingle similarity, which is what the
pipeline asks for: similar_groups() looks for these by the shingles themselves.
"""

from __future__ import annotations

import hashlib
from functools import lru_cache
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from langseg.llm.common import connected_components, cut, in_arrow, map_texts, stored

SEED = 42
N_PIVOTS = 16
#: Chance meetings in all buckets, per fingerprint, beyond which finer buckets are taken.
CHANCE = 256
#: Bands of min-wise hashes and hashes in each, for texts that are alike by shingles; bits in which fingerprints of such texts may differ.
BANDS, ROWS = 24, 5
WIDE = 28
#: Rounds in which every text that shares a band with another component is tried with one hub.
TRIES = 2
#: Texts that are checked beside one copy of a hub's text.
PER_HUB = 500


def fingerprint(text: str, shingle: int = 4) -> int:
    """Unsigned 64-bit SimHash of a text's word shingles, repeats included."""
    words = text.encode("utf-8", "replace").lower().split()  # of bytes, lower() and split() know ASCII only
    n = len(words)
    if not n:
        return 0
    joined, digest = b" ".join(words), xxhash.xxh64_digest
    if n <= shingle:
        return int.from_bytes(digest(joined, SEED), "big")
    lens = np.fromiter(map(len, words), np.int64, n)
    ends = np.cumsum(lens + 1) - 1
    starts = (ends - lens)[: n - shingle + 1].tolist()
    ends = ends[shingle - 1 :].tolist()
    m, ones = len(starts), np.zeros(64, np.int64)
    for at in range(0, m, 8192):
        block = b"".join([digest(joined[a:b], SEED) for a, b in zip(starts[at : at + 8192], ends[at : at + 8192])])
        ones += np.unpackbits(np.frombuffer(block, np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.uint16)
    return int.from_bytes(np.packbits(ones * 2 > m).tobytes(), "big")


def fingerprints(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shingle: int = 4) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed long."""
    def signed(t: str) -> list[tuple[int]]:
        f = fingerprint(t, shingle)
        return [(f - (1 << 64) if f >> 63 else f,)]

    return map_texts(docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")), ["doc_id"], "text", "fp long", signed)


def _pivots() -> list[int]:
    """The references: hashes of their numbers, as signed longs."""
    return [int.from_bytes(xxhash.xxh64_digest(b"pivot %d" % j, SEED), "big", signed=True) for j in range(N_PIVOTS)]


def distance_table(nodes: DataFrame) -> DataFrame:
    """nodes with t0 and t1: eight distances to pivots each, a byte per coordinate."""
    def packed(ps: list[int]) -> str:
        return " | ".join(f"shiftleft(CAST(bit_count(fp ^ {p}L) AS BIGINT), {8 * j})" for j, p in enumerate(ps))

    p = _pivots()
    return nodes.selectExpr("*", f"{packed(p[:8])} AS t0", f"{packed(p[8:])} AS t1")


def _within(max_bits: int) -> str:
    """Largest coordinate difference first, the verification last."""
    coords = [f"abs((shiftrightunsigned(a.t{t}, {8 * j}) & 255) - (shiftrightunsigned(b.t{t}, {8 * j}) & 255)) <= {max_bits}" for t in (0, 1) for j in range(8)]
    return " AND ".join([*coords, f"bit_count(a.fp ^ b.fp) <= {max_bits}"])


def _masks(n: int, max_bits: int) -> list[int]:
    """Signed masks, each of all but max_bits of the blocks; enough blocks for n fingerprints."""
    for b in range(max_bits + 2, 17):
        keep = b - max_bits
        if n * comb(b, keep) / 2 ** (64 * keep / b) <= CHANCE or b == 16:
            break
    edges = [64 * i // b for i in range(b + 1)]
    block = [(1 << edges[i + 1]) - (1 << edges[i]) for i in range(b)]
    masks = [sum(block[i] for i in c) for c in combinations(range(b), keep)]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def link_fingerprints(fps: DataFrame, max_bits: int = 4) -> DataFrame:
    """(fp, label) for every distinct fingerprint; equal labels are one component of the links."""
    nodes = cut(distance_table(fps.select("fp").distinct()))
    masks = _masks(nodes.count(), max_bits)

    def keyed(df: DataFrame) -> DataFrame:
        return df.select("*", F.posexplode(F.array(*map(F.lit, masks))).alias("k", "mask")).withColumn("key", F.col("fp").bitwiseAND(F.col("mask"))).drop("mask")

    keys = keyed(nodes)
    hubs = distance_table(keys.groupBy("k", "key").agg(F.min("fp").alias("fp"), F.count("*").alias("c")).filter("c > 1").drop("c"))
    near = keys.alias("a").join(hubs.alias("b"), F.expr(f"a.k = b.k AND a.key = b.key AND a.fp <> b.fp AND {_within(max_bits)}")).select(F.col("a.fp").alias("u"), F.col("b.fp").alias("v"))
    first = connected_components(near)
    named = cut(nodes.join(first, nodes.fp == first.node, "left").select("fp", "t0", "t1", F.coalesce("label", "fp").alias("comp")))
    again = keyed(named)
    rest = again.alias("a").join(again.alias("b"), F.expr(f"a.k = b.k AND a.key = b.key AND a.fp < b.fp AND a.comp <> b.comp AND {_within(max_bits)}")).select(F.col("a.comp").alias("u"), F.col("b.comp").alias("v"))
    second = connected_components(rest)
    return named.join(second, named.comp == second.node, "left").select("fp", F.coalesce("label", "comp").alias("label"))


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shingle: int = 4, max_bits: int = 4) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row; component_id is the smallest id that links reach."""
    per_doc = cut(fingerprints(docs, doc_id, text, shingle))
    first = per_doc.groupBy("fp").agg(F.min("doc_id").alias("least"))
    linked = link_fingerprints(per_doc, max_bits).withColumnRenamed("fp", "f").join(first, F.col("f") == F.col("fp")).select("f", "label", "least")
    linked = cut(linked)
    names = cut(linked.groupBy("label").agg(F.min("least").alias("component_id")).withColumnRenamed("label", "l"))
    of = linked.join(names, F.col("label") == F.col("l")).select("f", "component_id")
    return per_doc.join(of, F.col("fp") == F.col("f")).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def shingle_set(text: str, shingle: int = 5) -> np.ndarray:
    """Ascending hashes of a text's different word shingles; words as in fingerprint()."""
    words = text.encode("utf-8", "replace").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    joined, digest = b" ".join(words), xxhash.xxh64_digest
    if len(words) <= shingle:
        return np.frombuffer(digest(joined, SEED), ">u8").astype(np.uint64)
    lens = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(lens + 1) - 1
    starts = (ends - lens)[: len(words) - shingle + 1].tolist()
    return np.unique(np.frombuffer(b"".join([digest(joined[a:b], SEED) for a, b in zip(starts, ends[shingle - 1 :].tolist())]), ">u8").astype(np.uint64))


def alike(a: np.ndarray, b: np.ndarray, similarity: float) -> bool:
    """Whether two shingle sets' Jaccard similarity is at least similarity."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both >= similarity * (len(a) + len(b) - both) - 1e-9


@lru_cache(1)
def _minwise() -> tuple[np.ndarray, np.ndarray]:
    """Odd factors and offsets of the min-wise hashes, from a fixed mixing rule."""
    x = np.arange(1, 2 * BANDS * ROWS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x[::2] | np.uint64(1), x[1::2]


def band_keys(x: np.ndarray) -> list[int]:
    """A signed key for each band of `ROWS` min-wise hashes of a shingle set: sets of similarity s agree on one with probability s ** ROWS."""
    a, b = _minwise()
    low = np.full(len(a), np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(x), 4096):
        np.minimum(low, (x[at : at + 4096, None] * a + b).min(axis=0), out=low)
    key = (np.arange(1, BANDS + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    for column in low.reshape(BANDS, ROWS).T:
        key = (key ^ column) * np.uint64(0xFF51AFD7ED558CCD)
        key ^= key >> np.uint64(32)
    return key.view(np.int64).tolist()


def set_fingerprint(x: np.ndarray) -> int:
    """SimHash of a shingle set as a signed long."""
    if not len(x):
        return 0
    ones = np.unpackbits(x.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > len(x)).tobytes(), "big", signed=True)


def _near_enough(pairs: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """The pairs (u, v) that sizes and the pivot distance table don't rule out."""
    slim = nodes.select("node", "n", "fp", "t0", "t1")
    a, b = slim.alias("a"), slim.alias("b")
    met = pairs.join(a, F.expr("u = a.node")).join(b, F.expr(f"v = b.node AND least(a.n, b.n) >= {similarity} * greatest(a.n, b.n) - 1e-9 AND {_within(WIDE)}"))
    return met.select("u", "v")


def _verified(pairs: DataFrame, texts: DataFrame, shingle: int, similarity: float) -> DataFrame:
    """The pairs (u, v) of nodes whose texts are alike. The members of a large hub u are checked in parts of about `PER_HUB`, each with the hub's text."""
    def check(batches):
        hub, own = None, None
        for batch in batches:
            keep = []
            for u, salt, v, text in zip(*(batch.column(k).to_pylist() for k in range(4))):
                x = shingle_set(text or "", shingle)
                if v is None:
                    hub, own = (u, salt), x
                keep.append(v is not None and hub == (u, salt) and alike(own, x, similarity))
            yield batch.select([0, 2]).filter(pa.array(keep, pa.bool_()))

    pairs = cut(pairs.distinct())
    parts = cut(pairs.groupBy(F.col("u").alias("h")).agg(F.floor(F.count("*") / PER_HUB).cast("int").alias("parts")))
    members = pairs.join(parts, F.col("u") == F.col("h")).select("u", F.pmod(F.xxhash64("v"), F.col("parts") + 1).cast("int").alias("salt"), "v")
    members = members.join(texts, F.col("v") == F.col("node")).select("u", "salt", "v", "text")
    heads = parts.join(texts, F.col("h") == F.col("node")).select(F.col("h").alias("u"), F.explode(F.sequence(F.lit(0), F.col("parts"))).alias("salt"), F.lit(None).cast("long").alias("v"), "text")
    dealt = heads.unionByName(members).repartition("u", "salt").sortWithinPartitions("u", "salt", F.col("v").asc_nulls_first())
    return in_arrow(dealt, check, "u long, v long")


def _labelled(nodes: DataFrame, links: DataFrame | None, *keep: str) -> DataFrame:
    """(node, keep, comp): each node's component of the links (u, v); nodes without links are their own."""
    if links is None:
        return nodes.select("node", *keep, F.col("node").alias("comp"))
    found = connected_components(links).select(F.col("node").alias("f"), F.col("label").alias("found"))
    return nodes.join(found, F.col("node") == F.col("f"), "left").select("node", *keep, F.coalesce("found", "node").alias("comp"))


def _rare_first(sets: DataFrame, similarity: float) -> DataFrame:
    """(h, node, n, p, comp): of each shingle set the rarest shingles, as many as two alike sets can't both do without sharing one; p counts what is rarer still.

    sets: (node, n, comp, h), a row for each shingle. Shingles that no other set has are left out.
    """
    df = sets.groupBy(F.col("h").alias("g")).agg(F.count("*").alias("df"))
    ranked = sets.join(df, F.col("h") == F.col("g")).withColumn("p", F.row_number().over(W.partitionBy("node").orderBy("df", "h")) - 1)
    return ranked.filter((F.col("df") > 1) & (F.col("p") <= F.col("n") - F.ceil(similarity * F.col("n") - 1e-9))).select("h", "node", "n", "p", "comp")


def similar_groups(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """(doc_id, th, component_id) for every row with an id: texts whose sets of word shingles have a Jaccard similarity of at least similarity are linked; th is the text's hash.

    Fingerprints of such texts differ in up to `WIDE` bits, too many for blocks of
    bits to be candidates' keys. Texts meet by bands of min-wise hashes
    instead: two texts at 0.8 share none with probability (1 - 0.8 ** ROWS) **
    BANDS, 1 in 14 000, and more alike texts still more rarely. Equal sets are
    one node. In each of `TRIES` rounds every node is tried with one hub, the node of
    another component that meets most others in one of its bands; so copies of a kind are joined without
    becoming all their pairs. What still shares a band with another component is
    compared through its rarest shingles: alike sets share one of these, while texts
    that have grown apart from a common one don't, so this loses none and doesn't grow with the square
    of a group. Pairs are discarded by sizes and the pivot distance table, and verified on whole sets.
    """
    def rows(t: str) -> list[tuple]:
        x = shingle_set(t, shingle)
        return [(int.from_bytes(hashlib.blake2b(x.tobytes(), digest_size=8).digest(), "big", signed=True), len(x), set_fingerprint(x), band_keys(x))]

    plain = docs.filter(F.col(doc_id).isNotNull()).select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    plain = plain.withColumn("th", F.xxhash64("text"))
    per_doc = stored(map_texts(plain, ["doc_id", "th"], "text", "node long, n int, fp long, bands array<long>", rows), "shingles")
    nodes = per_doc.groupBy("node").agg(F.min(F.struct("doc_id", "th")).alias("at"), F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("bands").alias("bands"))
    nodes = stored(distance_table(nodes), "shingle-sets")
    entries = nodes.select("node", F.explode("bands").alias("key"))
    shared = cut(entries.groupBy("key").agg(F.count("*").alias("c")).filter("c > 1").select(F.col("key").alias("k"), "c"))
    met = cut(entries.join(shared, F.col("key") == F.col("k")).select("key", "node", "c"))
    degree = cut(met.groupBy("node").agg(F.sum("c").alias("deg")))
    where = nodes.join(degree.select("node"), "node", "left_semi").select("node", F.col("at.doc_id").alias("d"), F.col("at.th").alias("h"))
    texts = stored(plain.join(where, (F.col("doc_id") == F.col("d")) & (F.col("th") == F.col("h"))).select("node", "text").dropDuplicates(["node"]), "near-texts")
    links = tried = None
    for _ in range(TRIES):
        named = cut(met.select("key", "node").join(_labelled(degree, links, "deg").withColumnRenamed("node", "m"), F.col("node") == F.col("m")).select("key", "node", "deg", "comp"))
        hubs = cut(named.groupBy(F.col("key").alias("k")).agg(F.max(F.struct("deg", "node", "comp")).alias("hub"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).filter("lo < hi").select("k", "hub"))
        tries = named.join(hubs, F.col("key") == F.col("k")).filter("comp <> hub.comp").select(F.col("hub.node").alias("u"), F.col("node").alias("v"), "hub")
        if tried is not None:
            tries = tries.join(tried, ["u", "v"], "left_anti")
        tries = cut(tries.groupBy("v").agg(F.max("hub").alias("hub")).select(F.col("hub.node").alias("u"), "v"))
        new = cut(_verified(_near_enough(tries, nodes, similarity), texts, shingle, similarity))
        tried, links = (tries, new) if tried is None else (tried.union(tries), links.union(new))
    named = cut(met.select("key", "node").join(_labelled(degree, links).withColumnRenamed("node", "m"), F.col("node") == F.col("m")).select("key", "node", "comp"))
    mixed = named.groupBy(F.col("key").alias("k")).agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).filter("lo < hi").select("k")
    left = cut(named.join(mixed, F.col("key") == F.col("k")).select("node", "comp").distinct())
    sets = map_texts(texts.join(left, "node"), ["node", "comp"], "text", "h array<long>", lambda t: [(shingle_set(t, shingle).view(np.int64),)])
    rare = cut(_rare_first(sets.select("node", "comp", F.size("h").alias("n"), F.explode("h").alias("h")), similarity))
    a, b = rare.alias("a"), rare.alias("b")
    enough = f"{similarity / (1 + similarity)} * (a.n + b.n) - 1e-9"
    rest = a.join(b, F.expr(f"a.h = b.h AND a.node < b.node AND a.comp <> b.comp AND a.n - a.p >= {enough} AND b.n - b.p >= {enough}")).select(F.col("a.node").alias("u"), F.col("b.node").alias("v")).distinct()
    links = links.union(_verified(_near_enough(rest, nodes, similarity), texts, shingle, similarity))
    of = cut(_labelled(nodes.select("node", F.col("at.doc_id").alias("least")), links, "least"))
    names = cut(of.groupBy(F.col("comp").alias("l")).agg(F.min("least").alias("component_id")))
    named_nodes = of.join(names, F.col("comp") == F.col("l")).select(F.col("node").alias("f"), "component_id")
    return per_doc.select("doc_id", "th", "node").join(named_nodes, F.col("node") == F.col("f")).select("doc_id", "th", "component_id")


def one_of_each_group(docs: DataFrame, **options) -> DataFrame:
    """docs without the rows that are similar to one with a smaller id, directly or through others; of rows that share id and text one stays, rows without an id all stay."""
    kept = cut(similar_groups(docs, **options).filter(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias("__id"), F.col("th").alias("__th")))
    out = docs.join(kept.select("__id").distinct(), F.col("doc_id") == F.col("__id"), "left_semi")
    if kept.count() > kept.distinct().count():  # only where rows repeat do whole rows have to meet
        out = out.dropDuplicates(["doc_id", "text"])
    return out.unionByName(docs.filter(F.col("doc_id").isNull()))
