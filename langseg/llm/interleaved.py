"""Interleaved document sequences: ordered text and media references, resolved by digest.

A page is parsed into a sequence of items, each a struct of position, kind
("text" or "media"), text, the digest that a media item refers to, and its
caption. Media live in a store of their own, a Parquet table of (digest,
media) where media is a lossless 8-bit greyscale PNG, 64 samples wide. A join on
the digest resolves references; positions and captions come from the sequence
and so stay aligned with the text, whatever order the join returns rows in.

Defined cases: null html or text is empty; an empty text still has one media
item, of 64 zero samples; a figure without a caption has an empty one; a
reference whose digest is not in the store keeps its place with null features;
`img` elements that name no digest are media items with a null digest; repeated
rows give repeated sequences; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from html import escape
from html.parser import HTMLParser

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from langseg.llm.common import in_arrow, map_texts, stored

WIDTH = 64
SCHEME = "media:sha256:"
_SIGNATURE = b"\x89PNG\r\n\x1a\n"
ITEM = "struct<position:int,kind:string,text:string,digest:string,caption:string>"
#: Elements that end a run of text.
_BLOCKS = frozenset("p div li ul ol h1 h2 h3 h4 h5 h6 tr td th table article section nav aside header footer br pre blockquote figure figcaption title body html".split())
_SKIPPED = frozenset(("script", "style"))


def payload(text: str) -> bytes:
    """UTF-8 bytes of a text, zeros appended up to a positive multiple of 64."""
    data = text.encode("utf-8", "replace")
    return data + b"\0" * (WIDTH if not data else -len(data) % WIDTH)


def to_png(samples: bytes) -> bytes:
    """A greyscale PNG, 64 samples wide; the length must be a positive multiple of 64."""
    rows = np.frombuffer(samples, np.uint8).reshape(-1, WIDTH)
    raw = np.zeros((len(rows), WIDTH + 1), np.uint8)  # each row begins with its filter type, 0
    raw[:, 1:] = rows

    def chunk(kind: bytes, body: bytes) -> bytes:
        return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))

    return _SIGNATURE + chunk(b"IHDR", struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(raw, 1)) + chunk(b"IEND", b"")


def from_png(media: bytes) -> bytes:
    """The samples of what to_png has made; any damaged chunk is an error."""
    if media[:8] != _SIGNATURE:
        raise ValueError("not a PNG")
    at, body, height = 8, [], 0
    while at < len(media):
        (n,) = struct.unpack_from(">I", media, at)
        kind, data = media[at + 4 : at + 8], media[at + 8 : at + 8 + n]
        if struct.unpack_from(">I", media, at + 8 + n)[0] != zlib.crc32(kind + data):
            raise ValueError("damaged chunk")
        if kind == b"IHDR":
            height = struct.unpack_from(">I", data, 4)[0]
        elif kind == b"IDAT":
            body.append(data)
        at += 12 + n
    raw = np.frombuffer(zlib.decompress(b"".join(body)), np.uint8).reshape(height, WIDTH + 1)
    if raw[:, 0].any():
        raise ValueError("filtered rows")
    return raw[:, 1:].tobytes()


def caption_of(text: str) -> str:
    """The first line that has a word, its white space squeezed, at most eight words."""
    return next((" ".join(w[:8]) for line in text.split("\n") if (w := line.split())), "")


def to_html(text: str, digest: str) -> str:
    """A text as an article of paragraphs, its media in a figure after the first of them."""
    first, *rest = text.split("\n")
    figure = f'<figure><img src="{SCHEME}{digest}"><figcaption>{escape(caption_of(text))}</figcaption></figure>'
    return f"<article><p>{escape(first)}</p>{figure}" + "".join(f"<p>{escape(x)}</p>" for x in rest) + "</article>"


class _Sequence(HTMLParser):
    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.items: list[list] = []
        self.run: list[str] = []
        self.skip, self.caption, self.figure = 0, None, None

    def flush(self) -> None:
        text = " ".join("".join(self.run).split())
        self.run = []
        if text:
            self.items.append(["text", text, None, None])

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if tag in _SKIPPED:
            self.skip += 1
        if tag in _BLOCKS:
            self.flush()
        if tag == "figure":
            self.figure = None
        elif tag == "figcaption":
            self.caption = []
        elif tag == "img":
            self.flush()
            src, alt = dict(attrs).get("src") or "", dict(attrs).get("alt") or ""
            self.figure = ["media", None, src.removeprefix(SCHEME) if src.startswith(SCHEME) else None, alt]
            self.items.append(self.figure)

    def handle_endtag(self, tag: str) -> None:
        if tag in _SKIPPED:
            self.skip = max(0, self.skip - 1)
        if tag == "figcaption" and self.caption is not None:
            if self.figure is not None:
                self.figure[3] = " ".join("".join(self.caption).split())
            self.caption = None
        if tag in _BLOCKS:
            self.flush()

    def handle_data(self, data: str) -> None:
        if not self.skip:
            (self.run if self.caption is None else self.caption).append(data)


def parse(html: str) -> list[tuple]:
    """(position, kind, text, digest, caption) in document order."""
    p = _Sequence()
    p.feed(html)
    p.close()
    p.flush()
    return [(i, *item) for i, item in enumerate(p.items)]


def sequences(pages: DataFrame, page_id: str = "page_id", html: str = "html") -> DataFrame:
    """(page_id, items): the interleaved sequence of every page."""
    return map_texts(pages, [page_id], html, f"items array<{ITEM}>", lambda h: [([dict(zip(("position", "kind", "text", "digest", "caption"), x)) for x in parse(h)],)])


def resolve(seqs: DataFrame, store: DataFrame, key: str) -> DataFrame:
    """(key, position, digest, caption, media) for every media reference; media is null where the store lacks it."""
    refs = seqs.select(key, F.explode("items").alias("i")).filter("i.kind = 'media'").select(key, "i.position", "i.digest", "i.caption")
    return refs.join(store.select("digest", "media").dropDuplicates(["digest"]), "digest", "left")


_FEATURES = "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, samples string"


def features(media: bytes) -> tuple:
    """What is computed from stored bytes: sizes, digests and the shape of the samples' histogram."""
    samples = from_png(media)
    counts = np.bincount(np.frombuffer(samples, np.uint8), minlength=256)
    p = counts[counts > 0] / len(samples)
    entropy = -float((p * np.log2(p)).sum())
    return len(samples), hashlib.sha256(samples).hexdigest(), zlib.crc32(samples[-WIDTH:]), len(media), hashlib.sha256(media).hexdigest(), f"mode={int(counts.argmax())};used={len(p)};bits={entropy:.4f}"


def store_media(docs: DataFrame, text: str = "text") -> DataFrame:
    """(digest, media), one row for each row of docs, written to the shared folder and read back."""
    def rows(t: str) -> list[tuple]:
        p = payload(t)
        return [(hashlib.sha256(p).hexdigest(), to_png(p))]

    return stored(map_texts(docs, [], text, "digest string, media binary", rows), "media", compression="none")


def documents_with_media(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of docs: its text laid out as a page with its bytes as media, parsed, resolved and measured."""
    def rows(t: str) -> list[tuple]:
        p = payload(t)
        digest = hashlib.sha256(p).hexdigest()
        seq = parse(to_html(t, digest))
        media = next(x for x in seq if x[1] == "media")
        layout = hashlib.sha256("\x1e".join(f"{i}\x1f{k}\x1f{x or ''}\x1f{c or ''}" for i, k, x, _, c in seq).encode("utf-8", "replace")).hexdigest()
        return [(len(t.encode("utf-8", "replace")), media[3], media[0], media[4], len(seq) - 1, layout[:16])]

    refs = map_texts(docs, [doc_id], text, "n_bytes long, digest string, position int, caption string, n_texts int, layout string", rows)

    def measured(batches):
        import pyarrow as pa

        for b in batches:
            rows = [features(m) for m in b.column(1).to_pylist()]
            cols = list(zip(*rows)) or [[]] * 6
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())))], names=["digest", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "samples"])

    read = in_arrow(store_media(docs, text), measured, f"digest string, {_FEATURES}")
    per_digest = read.groupBy("digest").agg(*[F.min(c).alias(c) for c in read.columns[1:]])
    return refs.join(per_digest, "digest", "left").select(
        doc_id, "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256",
        F.concat_ws(";", F.concat(F.lit("at="), "position"), F.concat(F.lit("texts="), "n_texts"), F.concat(F.lit("layout="), "layout"), "samples").alias("feature"), "position", "caption",
    )
