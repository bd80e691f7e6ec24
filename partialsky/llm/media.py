"""Interleaved document sequences: ordered text and media references from HTML, with payloads resolved by digest.

``elements`` parses a page into (position, kind, text, ref, caption) structs in
reading order.  A caption belongs to the media of its figure, or is the alt
text.  ``resolved`` joins the references, which carry digests, with a media
table; every element keeps its place, so text, media and captions stay aligned.

``stored`` keeps the bytes of a text as an 8-bit greyscale PNG of 64 columns:
UTF-8, filled up with bytes 0 to a positive multiple of 64, losslessly; the
number of bytes before filling is in a private chunk.  ``features`` reads the
stored form back.

Null text is empty: one row of 64 zero bytes.  Null HTML has no elements.
Repeated rows are kept; equal payloads have one digest and are read once in
each partition that holds them.  A reference without
payload resolves to null.  Empty tables give empty results.  Columns of a page
that are named element or payload are replaced by the results of those names.
A digest that a large share of all references carry is not shuffled: it meets
its payload in a broadcast table of bounded length.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.llm.support import split_join, table, written

WIDTH = 64
_SIGNATURE = b"\x89PNG\r\n\x1a\n"
_SIZE_CHUNK = b"szLn"


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(data, zlib.crc32(kind)))


def encode_png(text: bytes) -> bytes:
    """The bytes as samples of an image of WIDTH columns, no row filtered."""
    fill = -len(text) % WIDTH if text else WIDTH
    rows = (len(text) + fill) // WIDTH
    lines = np.zeros((rows, WIDTH + 1), np.uint8)
    lines[:, 1:] = np.frombuffer(text + bytes(fill), np.uint8).reshape(rows, WIDTH)
    head = struct.pack(">IIBBBBB", WIDTH, rows, 8, 0, 0, 0, 0)
    return _SIGNATURE + _chunk(b"IHDR", head) + _chunk(_SIZE_CHUNK, struct.pack(">Q", len(text))) + _chunk(b"IDAT", zlib.compress(lines, 1)) + _chunk(b"IEND", b"")


def decode_png(media: bytes) -> tuple[bytes, int]:
    """Samples and number of bytes before filling; fails on anything but a sound image written by encode_png."""
    if media[:8] != _SIGNATURE:
        raise ValueError("no PNG")
    at, data, size, shape = 8, b"", None, None
    while at < len(media):
        (n,) = struct.unpack_from(">I", media, at)
        kind, body = media[at + 4 : at + 8], media[at + 8 : at + 8 + n]
        if struct.unpack_from(">I", media, at + 8 + n)[0] != zlib.crc32(body, zlib.crc32(kind)):
            raise ValueError("a damaged chunk")
        if kind == b"IHDR":
            shape = struct.unpack(">IIBBBBB", body)
        elif kind == _SIZE_CHUNK:
            (size,) = struct.unpack(">Q", body)
        elif kind == b"IDAT":
            data += body
        at += 12 + n
    if shape is None or size is None or shape[2:4] != (8, 0):
        raise ValueError("not 8-bit greyscale with a size")
    lines = np.frombuffer(zlib.decompress(data), np.uint8).reshape(shape[1], shape[0] + 1)
    if lines[:, 0].any():
        raise ValueError("filtered rows")
    return lines[:, 1:].tobytes(), size


def feature(payload: bytes) -> str:
    """Rows, mean sample and an average hash: 8 x 8 cells, a bit for each that is brighter than the image."""
    image = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH).astype(np.int64)
    rows = len(image)
    cut = np.arange(9) * rows // 8
    columns = image.reshape(rows, 8, 8).sum(axis=2)
    run = np.concatenate((np.zeros((1, 8), np.int64), np.cumsum(columns, axis=0)))
    cells = run[cut[1:]] - run[cut[:-1]]
    area = (np.diff(cut) * 8)[:, None]
    total = int(image.sum())
    bits = (cells * (rows * WIDTH) > total * area).ravel()
    return f"rows={rows};mean={total // (rows * WIDTH)};hash={int(''.join('01'[int(b)] for b in bits), 2):016x}"


def stored_batches(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
    for texts in batches:
        media = [encode_png((t or "").encode()) for t in texts.to_pylist()]
        yield pa.StructArray.from_arrays([pa.array([hashlib.sha256(m).hexdigest() for m in media], pa.string()), pa.array(media, pa.binary())], names=["digest", "media"])


def stored(text: Column) -> Column:
    """struct<digest, media>: the stored form of a text and its SHA-256."""

    def over(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        return stored_batches(batches)

    return F.arrow_udf(over, "struct<digest: string, media: binary>")(text)


_FEATURE_TYPE = "struct<n_bytes: long, payload_bytes: long, payload_sha256: string, tail_crc32: long, media_bytes: long, media_sha256: string, feature: string>"
_FEATURES = {"n_bytes": pa.int64(), "payload_bytes": pa.int64(), "payload_sha256": pa.string(), "tail_crc32": pa.int64(), "media_bytes": pa.int64(), "media_sha256": pa.string(), "feature": pa.string()}


def read_back(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
    for column in batches:
        rows = []
        for m in column.to_pylist():
            payload, size = decode_png(m)
            rows.append((size, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(m), hashlib.sha256(m).hexdigest(), feature(payload)))
        columns = list(zip(*rows)) or [()] * len(_FEATURES)
        yield pa.StructArray.from_arrays([pa.array(c, kind) for c, kind in zip(columns, _FEATURES.values())], names=list(_FEATURES))


def features(media: Column) -> Column:
    """A struct of what the stored bytes hold."""

    def over(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        return read_back(batches)

    return F.arrow_udf(over, _FEATURE_TYPE)(media)


_MEDIA = frozenset(("img", "video", "audio", "source", "embed"))
_SILENT = frozenset(("script", "style", "template", "noscript", "head"))
_INLINE = frozenset("a abbr b bdi bdo cite code data dfn em i kbd mark q s samp small span strong sub sup time tt u var wbr".split())
_BLANK = re.compile(r"\s+")


class Sequence(HTMLParser):
    """Collects the elements of one page."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.out: list[dict] = []
        self.words: list[str] = []
        self.silent, self.caption, self.figures = 0, None, []

    def flush(self) -> None:
        text = _BLANK.sub(" ", "".join(self.words)).strip()
        self.words = []
        if text:
            self.out.append({"kind": "text", "text": text, "ref": None, "caption": None})

    def handle_starttag(self, tag, attrs):
        attrs = dict(attrs)
        if tag in _SILENT:
            self.silent += 1
        elif tag == "figure":
            self.flush()
            self.figures.append(len(self.out))
        elif tag == "figcaption":
            self.flush()
            self.caption = []
        elif tag in _MEDIA and (ref := attrs.get("src") or attrs.get("data-src")):
            self.flush()
            self.out.append({"kind": "media", "text": None, "ref": ref.strip(), "caption": attrs.get("alt") or None})
        elif tag not in _INLINE and self.caption is None:
            self.flush()

    def handle_endtag(self, tag):
        if tag in _SILENT:
            self.silent = max(0, self.silent - 1)
        elif tag == "figcaption" and self.caption is not None:
            text, self.caption = _BLANK.sub(" ", "".join(self.caption)).strip(), None
            media = [e for e in self.out[self.figures[-1] if self.figures else len(self.out) :] if e["kind"] == "media"]
            for e in media:
                e["caption"] = text or e["caption"]
            if not media and text:
                self.out.append({"kind": "text", "text": text, "ref": None, "caption": None})
        elif tag == "figure" and self.figures:
            self.flush()
            self.figures.pop()
        elif tag not in _INLINE and self.caption is None:
            self.flush()

    def handle_data(self, data):
        if not self.silent:
            (self.words if self.caption is None else self.caption).append(data)

    def done(self) -> list[dict]:
        self.close()
        if self.caption is not None:
            self.words += self.caption
        self.flush()
        return [{"position": i, **e} for i, e in enumerate(self.out)]


_ELEMENT = pa.struct([("position", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("ref", pa.string()), ("caption", pa.string())])


def parse(html: str | None) -> list[dict]:
    page = Sequence()
    page.feed(html or "")
    return page.done()


def parsed(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
    for pages in batches:
        yield pa.array([parse(h) for h in pages.to_pylist()], pa.list_(_ELEMENT))


def elements(html: Column) -> Column:
    """The page as an array of structs in reading order."""

    def over(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        return parsed(batches)

    return F.arrow_udf(over, "array<struct<position: int, kind: string, text: string, ref: string, caption: string>>")(html)


def distinct_features(kept: DataFrame) -> DataFrame:
    """(digest, payload): the features of every different payload of a frame (digest, media)."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[str] = set()  # one partition's digests
        for b in batches:
            digests = b["digest"].to_pylist()
            new = []
            for i, d in enumerate(digests):
                if d not in seen:
                    seen.add(d)
                    new.append(i)
            for lo in range(0, len(new), 64):  # few at a time, so that memory follows the largest payload
                at = pa.array(new[lo : lo + 64], pa.int64())
                payload = next(read_back(iter([b["media"].take(at)])))
                yield pa.RecordBatch.from_arrays([b["digest"].take(at), payload], names=["digest", "payload"])

    found = kept.select("digest", "media").mapInArrow(over, f"digest string, payload {_FEATURE_TYPE}")
    return found.groupBy("digest").agg(F.first("payload").alias("payload"))


def resolved(pages: DataFrame, media: DataFrame, html: str = "html") -> DataFrame:
    """One row for each element of each page, its media resolved.

    A reference is the digest of its payload after ``sha256:``; ``media`` has a
    column digest, unique, and a column of any type named payload.  Page
    columns ride along but for html.
    """
    rest = [c for c in pages.columns if c not in (html, "element", "payload")]
    flat = pages.select(F.struct(*(F.col(f"`{c}`") for c in rest), F.lit(0).alias("_none")).alias("_page"), F.explode(elements(F.col(f"`{html}`"))).alias("element"))
    digest = F.when(F.col("element.kind") == "media", F.nullif(F.regexp_extract("element.ref", "^sha256:([0-9a-f]{64})$", 1), F.lit("")))
    flat = written(flat.withColumn("_key", digest), "elements")
    asked = flat.where("_key IS NOT NULL")
    counts = asked.groupBy("_key").agg(F.count(F.lit(1)).alias("_n"))
    side = counts.join(media.select(F.col("digest").alias("_key"), "payload"), "_key", "left")
    found = split_join(asked, side, ["_key"], asked.count())
    plain = flat.where("_key IS NULL").withColumn("payload", F.lit(None).cast(media.schema["payload"].dataType))
    return found.unionByName(plain).select(*(F.col(f"_page.`{c}`").alias(c) for c in rest), "element", "payload")


def op8_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    escaped = lambda c: F.regexp_replace(F.regexp_replace(F.coalesce(c, F.lit("")), "&", "&amp;"), "<", "&lt;")
    kept = docs.select("doc_id", "source", "lang", stored(F.col("text")).alias("m"))
    html = F.concat(F.lit('<article><figure><img src="sha256:'), F.col("m.digest"), F.lit('"><figcaption>'), escaped(F.col("source")), F.lit(" "), escaped(F.col("lang")), F.lit("</figcaption></figure></article>"))
    kept = written(kept.select("doc_id", html.alias("html"), "m.digest", "m.media"), "media")
    found = resolved(kept.select("doc_id", "html"), distinct_features(kept))
    return found.where("element.kind = 'media'").select("doc_id", "payload.*")
