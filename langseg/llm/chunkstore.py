"""Token ids in a content-addressed store.

Each text's ids, with an end id, are cut into chunks where a rolling hash over
the last `REACH` ids meets a mask, so that equal passages give equal chunks wherever they
stand. The store holds each different chunk once, under the SHA-256 of its bytes
(ids as little-endian 16-bit units). A document's recipe lists its chunks in order, with the
Merkle root over their digests; recipes are written in ascending order of doc_id, dealt to parts by ranges, and a
manifest gives each part its own Merkle root and how many ids stand before it, so that one pass writes recipes with
their places. Reading back checks every chunk against its digest and every recipe against its root; documents of equal
roots are put together once.

One pass over the texts gives chunks and recipes together: tasks hand on a chunk's bytes the
first time they meet it, and one shuffle, by digest for chunks and by document
for recipes, brings the same chunks of different tasks together. However many copies of
a text there are, no task gets more of its bytes than there are tasks.

Encoding is the tokenizers library's own, markers of special tokens included as plain
encode() takes them. Ids are those of the whole text.

Defined cases: null text is empty, and an empty text is its end id alone; rows
with a null id come first; rows that share an id follow each other, in an order fixed by their
content, each with a start of its own; an empty table gives empty files.
"""

from __future__ import annotations

import hashlib
import json
import os
import uuid
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from langseg.llm.common import in_arrow, pa_types, schema_of, shared_dir

END = 0
REACH = 8
LEAST, MEAN_BITS, MOST = 64, 9, 4096
#: Pieces whose ids a worker remembers.
MOST_PIECES = 600_000
MOST_SEEN = 400_000


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from langseg import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: Pieces that are looked up together.
BLOCK_PIECES = 1 << 20
#: Classes of characters for the byte-level splitting rule. `_BAD` stands for what isn't written out here: plain texts have
#: ASCII but its control characters, and the Latin-1 letters with × and ÷ (in UTF-8 the byte C3 and one more).
_BAD, _LETTER, _DIGIT, _MARK, _SPACE = range(5)


def _classes() -> bytes:
    of = bytearray(256)
    for b in range(0x20, 0x7F):
        of[b] = _LETTER if chr(b).isalpha() else _DIGIT if chr(b).isdigit() else _MARK
    for b in (*range(9, 14), 0x20):
        of[b] = _SPACE
    of[0xC3] = _LETTER
    of[0x80:0xC0] = bytes([_LETTER]) * 64  # a character's second byte; after any byte but C3 the text isn't plain anyway
    return bytes(of)


_CLASS = _classes()


def piece_starts(data: bytes, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the pieces of the byte-level splitting rule begin in texts that stand one after the other, and whether each text is plain.

    The rule: contractions, letters, digits, other marks, each but the first with a blank before it; white space up to the
    last of it before a piece. Only a plain text's pieces are right.
    """
    n = len(data)
    raw = np.frombuffer(data, np.uint8)
    kind = np.frombuffer(data.translate(_CLASS), np.uint8)
    begins = np.concatenate([[0], ends[:-1]])
    plain = np.ones(len(ends), np.bool_)
    if not n:
        return np.zeros(0, np.int64), plain
    if not data.isascii():
        kind = kind.copy()
        lead = np.nonzero(raw == 0xC3)[0]
        lead = lead[np.isin(raw[lead + 1], (0x97, 0xB7))]
        kind[lead] = kind[lead + 1] = _MARK
    bad = np.nonzero(kind == _BAD)[0]
    plain[np.searchsorted(ends, bad, "right")] = False
    first = np.zeros(n + 1, np.bool_)
    first[begins] = True
    first = first[:n]
    at = first.copy()
    at[1:] |= kind[1:] != kind[:-1]
    space = kind == _SPACE
    # the last white space before something else is apart; a blank goes with what follows
    last = space[:-1] & ~space[1:] & ~first[1:]
    at[:-1] |= last
    at[1:] &= ~(last & (raw[:-1] == 0x20))
    if 0x27 in data:
        mark = np.nonzero((raw == 0x27) & at)[0]
        padded = np.concatenate([raw, [0, 0]])
        opens = np.concatenate([first, [True, True]])
        one, two = padded[mark + 1], padded[mark + 2]
        inside = ~opens[mark + 1]
        short = inside & np.isin(one, list(b"stmd"))
        long = inside & ~opens[mark + 2] & (((two == ord("e")) & ((one == ord("r")) | (one == ord("v")))) | ((one == ord("l")) & (two == ord("l"))))
        end = (mark + 2 + long)[short | long]
        at[mark[short | long] + 1] = False
        at[end[end < n]] = True
    return np.nonzero(at)[0], plain


class Encoder:
    """Ids of texts as bytes, two per id.

    A byte-level tokenizer encodes the pieces that its splitting rule makes one by one. Texts of plain characters are split
    here, many at a time, and the library is asked for each different piece once while a bounded memory holds it; any other text goes to the library whole.
    """

    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.t, self.pieces = Tokenizer.from_file(path), Tokenizer.from_file(path)
        spec = json.loads(self.t.to_str())
        rule = spec["pre_tokenizer"] or {}
        self.splits = not spec["normalizer"] and rule.get("type") == "ByteLevel" and not rule.get("add_prefix_space") and rule.get("use_regex", True)
        self.pieces.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.CharDelimiterSplit("\0"), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        self.added = [x["content"].encode() for x in spec["added_tokens"]]
        vocab = self.t.get_vocab(with_added_tokens=True)
        if max(vocab.values()) > 0xFFFF:
            raise ValueError("ids need more than 16 bits")
        self.width = np.zeros(max(vocab.values()) + 1, np.int64)  # bytes of each id: one character of its name stands for each
        for name, i in vocab.items():
            self.width[i] = len(name)
        # pieces met of late, and those before them: when the first are too many they become the second, so that what returns stays
        self.known: dict[bytes, bytes] = {}
        self.older: dict[bytes, bytes] = {}

    def whole(self, text: str) -> bytes:
        return np.array(self.t.encode(text, add_special_tokens=False).ids, np.uint16).tobytes()

    def learn(self, new: list[bytes]) -> dict[bytes, bytes]:
        """Have the library encode pieces, many at once, and cut its ids where pieces end."""
        parts = [b"\0".join(new[at : at + 256]).decode("utf-8") for at in range(0, len(new), 256)]
        ids = np.concatenate([np.array(e.ids, np.uint16) for e in self.pieces.encode_batch_fast(parts, add_special_tokens=False)])
        ends = np.cumsum(np.fromiter(map(len, new), np.int64, len(new)))
        at = np.cumsum(self.width[ids])
        cuts = np.searchsorted(at, ends)
        if at[-1] != ends[-1] or not (at[cuts] == ends).all():  # a piece's end inside an id can't be
            raise AssertionError("pieces don't add up")
        data, cuts = ids.tobytes(), (2 * (cuts + 1)).tolist()
        return dict(zip(new, [data[a:b] for a, b in zip([0, *cuts], cuts)]))

    def looked_up(self, pieces: pa.Array) -> tuple[bytes, np.ndarray]:
        """The pieces' ids, one after the other, and where each piece's end."""
        met = pieces.dictionary_encode()
        different = met.dictionary.to_numpy(zero_copy_only=False).tolist()
        ids = list(map(self.known.get, different))
        if late := [x for x, i in zip(different, ids) if i is None]:
            found = {x: i for x, i in zip(late, map(self.older.get, late)) if i is not None}
            if new := [x for x in late if x not in found]:
                found.update(self.learn(new))
            if 2 * (len(self.known) + len(found)) > MOST_PIECES:
                self.known, self.older = {}, self.known
            self.known.update(found)
            ids = [found[x] if i is None else i for x, i in zip(different, ids)]
        out = pa.array(ids, pa.large_binary()).take(met.indices)
        ends = np.frombuffer(out.buffers()[1], np.int64)[out.offset + 1 : out.offset + 1 + len(out)]
        return out.buffers()[2].to_pybytes()[: ends[-1]], ends

    def split(self, data: bytes, ends: np.ndarray, starts: np.ndarray) -> list[bytes]:
        """The ids of plain texts that stand one after the other up to `ends`, their pieces beginning at `starts`."""
        limits = np.concatenate([starts, [len(data)]]).astype(np.int32)
        whole = pa.py_buffer(data)
        found, upto, base = [], [np.zeros(1, np.int64)], 0
        for lo in range(0, len(starts), BLOCK_PIECES):
            part = limits[lo : lo + BLOCK_PIECES + 1]
            ids, cuts = self.looked_up(pa.BinaryArray.from_buffers(pa.binary(), len(part) - 1, [None, pa.py_buffer(part), whole]))
            found.append(ids)
            upto.append(cuts + base)
            base += len(ids)
        ids, cuts = b"".join(found), np.concatenate(upto)[np.searchsorted(starts, ends)].tolist()
        return [ids[a:b] for a, b in zip([0, *cuts], cuts)]

    def encode(self, texts: list[str | None] | pa.Array) -> list[bytes]:
        """The ids of each text, without an end id; null texts count as empty."""
        texts = texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string())
        if not len(texts):
            return []
        texts = texts.fill_null("") if texts.null_count else texts
        if not self.splits:
            return [self.whole(t) for t in texts.to_pylist()]
        data, ends = joined(texts)
        starts, plain = piece_starts(data, ends)
        if any(x in data for x in self.added):
            plain &= [not any(x in t for x in self.added) for t in texts.cast(pa.binary()).to_pylist()]
        if plain.all():
            return self.split(data, ends, starts)
        data, ends = joined(texts.filter(pa.array(plain)))
        split = iter(self.split(data, ends, piece_starts(data, ends)[0]))
        return [next(split) if p else self.whole(texts[i].as_py()) for i, p in enumerate(plain)]


def joined(texts: pa.Array) -> tuple[bytes, np.ndarray]:
    """The UTF-8 bytes of texts one after the other, and where each ends."""
    at = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    data = texts.buffers()[2]
    return data[int(at[0]) : int(at[-1])].to_pybytes() if data is not None else b"", at[1:] - at[0]


@lru_cache(2)
def encoder(path: str) -> Encoder:
    """The process's encoder: what one task has learned serves the next."""
    return Encoder(path)


@lru_cache(1)
def _gears() -> np.ndarray:
    """A 64-bit number for each id, from a fixed mixing rule."""
    x = np.arange(1 << 16, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x632BE59BD9B4E019)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(27))


def chunk_ends(ids: np.ndarray) -> list[int]:
    """Ends of the chunks of one text's ids."""
    n = len(ids)
    if n <= LEAST:
        return [n]
    g = _gears()[ids]
    h = g.copy()
    k = 1
    while k < REACH:  # sums over 2, 4, 8 ids: REACH is a power of two
        h[k:] += h[:-k] << np.uint64(k)
        k *= 2
    marks = (np.nonzero((h >> np.uint64(64 - MEAN_BITS)) == 0)[0] + 1).tolist()
    ends, last = [], 0
    for m in [*marks, n]:
        while m - last > MOST:
            last += MOST
            ends.append(last)
        if m - last >= LEAST or m == n:
            if m > last:
                ends.append(m)
                last = m
    return ends


class Tree:
    """Root of a binary tree over digests as they come; leaves and inner nodes are hashed apart, an odd node moves up."""

    def __init__(self) -> None:
        self.n, self.stack = 0, []

    def add(self, digest: bytes) -> None:
        node, size = hashlib.sha256(b"\0" + digest).digest(), 1
        while self.stack and self.stack[-1][1] == size:
            node, size = hashlib.sha256(b"\1" + self.stack.pop()[0] + node).digest(), 2 * size
        self.stack.append((node, size))
        self.n += 1

    def root(self) -> bytes:
        if not self.stack:
            return hashlib.sha256(b"").digest()
        node = self.stack[-1][0]
        for left, _ in reversed(self.stack[:-1]):
            node = hashlib.sha256(b"\1" + left + node).digest()
        return node


def merkle(digests: list[bytes]) -> bytes:
    tree = Tree()
    for d in digests:
        tree.add(d)
    return tree.root()


_RECIPE = "n_tokens long, chunks array<struct<digest:binary,n:int>>, root binary"
_PLACE = "part int, inside long"
_MANIFEST = "part int, n_docs long, n_tokens long, root binary, base long"


def write_store(docs: DataFrame, path: str, tokenizer: str, doc_id: str = "doc_id", text: str = "text") -> None:
    """Write path/store: kind=chunk, and kind=parts (recipes without places yet)."""
    more = f"kind string, digest binary, data binary, {_RECIPE}"
    base = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    schema = schema_of(base, ["doc_id"], more)
    def rows(batches):
        enc, seen, types = encoder(tokenizer), set(), pa_types(schema)
        tail = END.to_bytes(2, "little")

        def table(n: int, **columns) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([columns.get(name, pa.nulls(n, t)) for name, t in zip(schema.names, types)], names=schema.names)

        item = types[schema.names.index("chunks")].value_type
        for b in batches:
            if not b.num_rows:
                continue
            digests, sizes, ends, lengths, roots, new, pieces = [], [], [0], [], [], [], []
            for data in enc.encode(b.column(1)):
                data += tail
                begin, tree = 0, Tree()
                for end in chunk_ends(np.frombuffer(data, np.uint16)):
                    piece = data[2 * begin : 2 * end]
                    digest = hashlib.sha256(piece).digest()
                    digests.append(digest)
                    sizes.append(end - begin)
                    tree.add(digest)
                    begin = end
                    if digest not in seen:
                        if len(seen) >= MOST_SEEN:
                            seen.clear()
                        seen.add(digest)
                        new.append(digest)
                        pieces.append(piece)
                ends.append(len(digests))
                lengths.append(begin)
                roots.append(tree.root())
            chunks = pa.StructArray.from_arrays([pa.array(digests, pa.binary()), pa.array(sizes, pa.int32())], fields=[item.field(0), item.field(1)])
            if new:
                yield table(len(new), kind=pa.array(["chunk"] * len(new)), digest=pa.array(new, pa.binary()), data=pa.array(pieces, pa.binary()))
            n = b.num_rows
            yield table(n, doc_id=b.column(0), kind=pa.array(["parts"] * n), n_tokens=pa.array(lengths, pa.int64()), chunks=pa.ListArray.from_arrays(pa.array(ends, pa.int32()), chunks, type=types[schema.names.index("chunks")]), root=pa.array(roots, pa.binary()))

    def once(batches):
        """Chunks arrive in order of digest: the first of each stays."""
        last = None
        for b in batches:
            keep = []
            for d in b.column("digest").to_numpy(zero_copy_only=False).tolist():
                keep.append(d is None or d != last)
                last = d
            yield b if all(keep) else b.filter(pa.array(keep, pa.bool_()))

    dealt = in_arrow(base, rows, schema).repartition(F.coalesce(F.col("digest"), F.xxhash64("doc_id").cast("string").cast("binary"))).sortWithinPartitions("digest")
    in_arrow(dealt, once, schema).write.partitionBy("kind").option("compression", "zstd").parquet(f"{path}/store")


def write(docs: DataFrame, path: str, tokenizer: str | None = None, doc_id: str = "doc_id", text: str = "text") -> None:
    """Write the store: chunks, recipes in ascending order of doc_id, and the manifest that says where each part of them begins."""
    spark = docs.sparkSession
    write_store(docs, path, tokenizer or tokenizer_path(), doc_id, text)
    id_type = docs.schema[doc_id].dataType.simpleString()
    parts = spark.read.schema(f"doc_id {id_type}, {_RECIPE}, kind string").parquet(f"{path}/store").filter("kind = 'parts'").drop("kind")
    # the row's number only tells equal recipes of one id apart, so that many of them don't have to share a part
    order = [F.col("doc_id").asc_nulls_first(), F.col("root"), F.col("row")]
    ranged = parts.withColumn("row", F.monotonically_increasing_id()).repartitionByRange(*order).sortWithinPartitions(*order).drop("row").withColumn("part", F.spark_partition_id())
    schema = schema_of(ranged, ranged.columns, "inside long, sealed struct<n_docs:long,n_tokens:long,root:binary>")
    sealed = pa_types(schema)[-1]

    def placed(batches):
        """Each recipe's place in its part; the part's last recipe carries what the manifest says of the part."""
        total, tree, held = 0, Tree(), None

        def out(batch: pa.RecordBatch, last: bool) -> pa.RecordBatch:
            seal = [None] * batch.num_rows
            if last:
                seal[-1] = {"n_docs": tree.n, "n_tokens": total, "root": tree.root()}
            return pa.RecordBatch.from_arrays([*batch.columns, pa.array(seal, sealed)], names=schema.names)

        for b in batches:
            if not b.num_rows:
                continue
            if held is not None:
                yield out(held, False)
            n = b.column("n_tokens").to_numpy(zero_copy_only=False).astype(np.int64)
            held = pa.RecordBatch.from_arrays([*b.columns, pa.array(total + np.cumsum(n) - n, pa.int64())], names=schema.names[:-1])
            total += int(n.sum())
            for r in b.column("root").to_pylist():
                tree.add(r)
        if held is not None:
            yield out(held, True)

    in_arrow(ranged, placed, schema).write.option("compression", "zstd").parquet(f"{path}/recipes")
    seals = spark.read.schema("part int, sealed struct<n_docs:long,n_tokens:long,root:binary>").parquet(f"{path}/recipes").filter("sealed IS NOT NULL").select("part", "sealed.*")
    before = W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)  # a row for each part
    seals.withColumn("base", F.coalesce(F.sum("n_tokens").over(before), F.lit(0))).coalesce(1).write.parquet(f"{path}/manifest")


def read_chunks(spark: SparkSession, path: str) -> DataFrame:
    """(digest, data) of every stored chunk."""
    return spark.read.schema("digest binary, data binary, kind string").parquet(f"{path}/store").filter("kind = 'chunk'").drop("kind")


def read_recipes(spark: SparkSession, path: str, id_type: str = "bigint") -> DataFrame:
    """(doc_id, n_tokens, chunks, root, start)."""
    recipes = spark.read.schema(f"doc_id {id_type}, {_RECIPE}, {_PLACE}").parquet(f"{path}/recipes")
    manifest = spark.read.schema(_MANIFEST).parquet(f"{path}/manifest").select(F.col("part").alias("of"), "base")  # a row for each part
    return recipes.join(F.broadcast(manifest), F.col("part") == F.col("of")).select("doc_id", "n_tokens", "chunks", "root", (F.col("base") + F.col("inside")).alias("start"))


def crc_shift(crc: int | np.ndarray, n: int | np.ndarray) -> np.ndarray:
    """The CRC-32 registers crc after n zero bytes each, without the start and end inversions."""
    crc, n = np.array(crc, np.uint32, ndmin=1), np.array(n, np.int64, ndmin=1)
    for k in range(int(n.max(initial=0)).bit_length()):
        at = np.nonzero((n >> k) & 1)[0]
        by, x = _shifts(k), crc[at]
        crc[at] = by[0][x & 255] ^ by[1][(x >> 8) & 255] ^ by[2][(x >> 16) & 255] ^ by[3][x >> 24]
    return crc


@lru_cache(64)
def _shifts(k: int) -> np.ndarray:
    """What each value of each of a register's four bytes becomes after 2 to the power k zero bytes."""
    return np.array([[_times(v << 8 * j, _power(1 << k)) for v in range(256)] for j in range(4)], np.uint32)


def _times(a: int, b: int) -> int:
    """Product of two polynomials modulo the CRC-32 polynomial, bits reflected."""
    out = 0
    while a:
        if a & 0x80000000:
            out ^= b
        a = (a << 1) & 0xFFFFFFFF
        b = (b >> 1) ^ (0xEDB88320 if b & 1 else 0)
    return out


def _power(n: int) -> int:
    """x to the power 8 n."""
    out, square, n = 0x80000000, 0x40000000, 8 * n
    while n:
        if n & 1:
            out = _times(out, square)
        square = _times(square, square)
        n >>= 1
    return out


def measured(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", tokenizer: str | None = None) -> DataFrame:
    """Per row, from the files: doc_id, start, n_tokens, ids_crc32, n_chunks, root."""
    spark = docs.sparkSession
    path = f"{shared_dir(spark)}/ids-{uuid.uuid4().hex}"
    write(docs, path, tokenizer, doc_id, text)
    recipes = read_recipes(spark, path, docs.schema[doc_id].dataType.simpleString())

    def crcs(batches):
        for b in batches:
            out = []
            for d, data in zip(*(b.column(k).to_numpy(zero_copy_only=False) for k in range(2))):
                if hashlib.sha256(data).digest() != d:
                    raise ValueError("a chunk doesn't match its digest")
                out.append(zlib.crc32(np.frombuffer(data, "<u2").astype("<u4").tobytes()))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.int64())], names=["digest", "crc"])

    known = in_arrow(read_chunks(spark, path), crcs, "digest binary, crc long")
    texts = recipes.select("root", "n_tokens", "chunks").dropDuplicates(["root"])
    asked = texts.select(F.col("root").alias("of"), "n_tokens", F.posexplode("chunks").alias("i", "c")).select("of", "n_tokens", "i", F.col("c.digest").alias("digest"), F.col("c.n").alias("n"))
    lists = asked.join(known, "digest").groupBy("of").agg(F.first("n_tokens").alias("n_all"), F.array_sort(F.collect_list(F.struct("i", "crc", "n", "digest"))).alias("found"))

    def combine(batches):
        for b in batches:
            if not b.num_rows:
                continue
            limits = b.column(2).offsets.to_numpy().astype(np.int64)
            items = dict(zip(("i", "crc", "n", "digest"), b.column(2).values.slice(limits[0], limits[-1] - limits[0]).flatten()))
            limits -= limits[0]
            n, begins, ends = items["n"].to_numpy().astype(np.int64), limits[:-1], limits[1:]  # a document has a chunk at least
            digests = items["digest"].to_numpy(zero_copy_only=False).tolist()
            for root, lo, hi in zip(b.column(0).to_pylist(), begins.tolist(), ends.tolist()):
                if merkle(digests[lo:hi]) != root:
                    raise ValueError("a recipe doesn't match its root")
            if (np.add.reduceat(n, begins) != b.column(1).to_numpy()).any():
                raise ValueError("a recipe's lengths don't add up")
            upto = np.cumsum(n)
            after = np.repeat(upto[ends - 1], ends - begins) - upto
            crc = np.bitwise_xor.reduceat(crc_shift(items["crc"].to_numpy().astype(np.uint32), 4 * after), begins)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(crc.astype(np.int64)), pa.array((ends - begins).astype(np.int32))], names=["of", "ids_crc32", "n_chunks"])

    read = in_arrow(lists, combine, "of binary, ids_crc32 long, n_chunks int")
    # a left join, so that a document whose chunks are not all there is an error, not a row less
    both = recipes.select("doc_id", "start", "n_tokens", "root").join(read, F.col("root") == F.col("of"), "left")
    whole = F.when(F.col("of").isNull(), F.raise_error(F.lit("chunks of a document are missing")).cast("long")).otherwise(F.col("ids_crc32"))
    return both.select("doc_id", "start", "n_tokens", whole.alias("ids_crc32"), "n_chunks", F.lower(F.hex("root")).alias("root"))


def reconstructed(spark: SparkSession, path: str, id_type: str = "bigint") -> DataFrame:
    """(doc_id, start, data): every document's ids put together again from its chunks."""
    r = read_recipes(spark, path, id_type).withColumn("row", F.monotonically_increasing_id())
    parts = r.select("row", "doc_id", "start", F.posexplode("chunks").alias("i", "c")).select("row", "doc_id", "start", "i", F.col("c.digest").alias("digest"))
    return parts.join(read_chunks(spark, path), "digest").groupBy("row", "doc_id", "start").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", "data"))), lambda x: F.hex(x["data"])), "").alias("h")).select("doc_id", "start", F.unhex("h").alias("data"))
