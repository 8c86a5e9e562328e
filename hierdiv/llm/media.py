"""Interleaved document sequences: ordered text and media references, with media resolved by digest.

Media are stored once per digest and task as 8-bit grey PNG (64 samples a row, lossless). A page's HTML is
parsed to ordered structs, each a run of text or a media reference with its caption; references meet the
stored media by digest. Decoding happens where the media lie: what moves is a row of facts per digest,
never the samples.

Edge cases: a null text is an empty one; an empty payload is 64 zero bytes; equal texts share a digest and
so every value; a reference whose digest isn't in the store keeps its position with null facts; broken HTML
gives what could be parsed; a media reference is never dropped. Texts are stored whole, whatever their length. Rows that share an id keep
their own values; other columns than the named ones are not read.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table

#: Samples in a row of a stored picture; payloads are filled up to a multiple of it.
WIDTH = 64
_SIGNATURE = b"\x89PNG\r\n\x1a\n"
_SCHEME = "media:sha256:"
_BREAKS = {"p", "div", "br", "li", "h1", "h2", "h3", "h4", "h5", "h6", "tr", "article", "section", "figure", "figcaption", "table", "ul", "ol"}
_HIDDEN = {"script", "style", "noscript", "template"}
_MEDIA = {"img", "video", "audio", "source"}


def padded(text: str | None) -> bytes:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + bytes((-len(raw)) % WIDTH if raw else WIDTH)


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def encode_png(payload: bytes) -> bytes:
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    lines = np.zeros((len(rows), WIDTH + 1), np.uint8)  # filter 0 before each row
    lines[:, 1:] = rows
    head = struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)
    return _SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(lines.tobytes(), 4)) + _chunk(b"IEND", b"")


def decode_png(data: bytes) -> bytes:
    """The samples of an 8-bit grey PNG with filter 0, every chunk's checksum verified."""
    if data[:8] != _SIGNATURE:
        raise ValueError("not a PNG")
    at, packed, shape = 8, [], None
    while at < len(data):
        (size,) = struct.unpack_from(">I", data, at)
        kind, body = data[at + 4 : at + 8], data[at + 8 : at + 8 + size]
        if zlib.crc32(kind + body) != struct.unpack_from(">I", data, at + 8 + size)[0]:
            raise ValueError("a chunk's checksum differs")
        if kind == b"IHDR":
            shape = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            packed.append(body)
        at += 12 + size
    if shape is None or shape[2:] != (8, 0, 0, 0, 0):
        raise ValueError("only 8-bit grey pictures")
    lines = np.frombuffer(zlib.decompress(b"".join(packed)), np.uint8).reshape(shape[1], shape[0] + 1)
    if lines[:, 0].any():
        raise ValueError("only filter 0")
    return lines[:, 1:].tobytes()


def feature(samples: np.ndarray) -> str:
    """A 64-bit mean hash of the picture, in hexadecimal, and the mean and spread of its samples."""
    edges = np.linspace(0, len(samples), 65).astype(np.int64)
    sums = np.concatenate([[0], np.cumsum(samples, dtype=np.int64)])
    mean = (sums[edges[1:]] - sums[edges[:-1]]) / np.maximum(1, edges[1:] - edges[:-1])
    bits = int("".join("1" if x else "0" for x in mean >= samples.mean()), 2)
    return f"{bits:016x}:{samples.mean():.6f}:{samples.std():.6f}"


class _Pieces(HTMLParser):
    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.out, self.text, self.hidden, self.caption, self.last = [], [], 0, None, None

    def _flush(self):
        run = " ".join("".join(self.text).split())
        self.text = []
        if run and self.caption is not None:
            self.caption.append(run)
        elif run:
            self.out.append({"kind": "text", "text": run, "digest": None, "caption": None})

    def handle_starttag(self, tag, attrs):
        if tag in _HIDDEN:
            self.hidden += 1
        if tag in _BREAKS or tag in _MEDIA:
            self._flush()
        if tag == "figcaption":
            self.caption = []
        if tag in _MEDIA:
            of = dict(attrs)
            src = of.get("src") or ""
            self.last = {"kind": "media", "text": None, "digest": src.removeprefix(_SCHEME) if src.startswith(_SCHEME) else src, "caption": of.get("alt")}
            self.out.append(self.last)

    def handle_endtag(self, tag):
        if tag in _HIDDEN and self.hidden:
            self.hidden -= 1
        if tag in _BREAKS:
            self._flush()
        if tag == "figcaption" and self.caption is not None:
            if self.last is not None and self.caption:
                self.last["caption"] = " ".join(self.caption)
            self.caption = None
        if tag == "figure":
            self.last = None

    def handle_data(self, data):
        if not self.hidden:
            self.text.append(data)

    def pieces(self) -> list[dict]:
        self.close()
        self._flush()
        return self.out


def parse_sequence(page: str | None) -> list[dict]:
    """Ordered text runs and media references of a page; a figure's caption goes to its media."""
    parser = _Pieces()
    parser.feed(page or "")
    return parser.pieces()


_PIECES = pa.schema([("kind", pa.string()), ("text", pa.string()), ("digest", pa.string()), ("caption", pa.string())])
_PIECE_COLUMNS = "position int, kind string, text string, digest string, caption string"


def _parser(page: str, kept: list[str]):
    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sequences = [parse_sequence(p.as_py()) for p in batch.column(page)]
            row = pa.array([i for i, s in enumerate(sequences) for _ in s], pa.int64())
            position = pa.array([i for s in sequences for i in range(len(s))], pa.int32())
            pieces = pa.RecordBatch.from_pylist([p for s in sequences for p in s], _PIECES)
            yield pa.RecordBatch.from_arrays([*(batch.column(c).take(row) for c in kept), position, *pieces.columns], [*kept, "position", *_PIECES.names])

    return parse


def interleaved(pages: DataFrame, key: str = "doc_id", column: str = "html", carry: tuple[str, ...] = ()) -> DataFrame:
    """One row per piece of each page: doc_id, the columns to carry, position, kind, text, digest, caption."""
    own = pages.select(F.col(key).cast("long").alias("doc_id"), *carry, column)
    carried = "".join(f"`{c}` {own.schema[c].dataType.simpleString()}, " for c in ("doc_id", *carry))
    return own.mapInArrow(_parser(column, ["doc_id", *carry]), carried + _PIECE_COLUMNS)


def _store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    written: set[bytes] = set()
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            pages, sizes, digests, media = [], [], [], []
            part = batch.slice(at, 256)
            for text in part.column("text"):
                payload = padded(text.as_py())
                digest = hashlib.sha256(payload).hexdigest()
                size = len((text.as_py() or "").encode("utf-8", "surrogatepass"))
                pages.append(f'<article><p>Stored text</p><figure><img src="{_SCHEME}{digest}" alt=""><figcaption>{size} bytes</figcaption></figure></article>')
                sizes.append(size)
                digests.append(digest)
                key = bytes.fromhex(digest)
                media.append(None if key in written else encode_png(payload))
                written.add(key)
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id").cast(pa.int64()), pa.array(sizes, pa.int64()), pa.array(pages), pa.array(digests), pa.array(media, pa.binary())],
                ["doc_id", "n_bytes", "html", "digest", "media"],
            )


def store_media(docs: DataFrame, name: str = "media") -> DataFrame:
    """Writes (doc_id, n_bytes, html, digest, media) and reads it back. A digest's bytes are written once per task."""
    return stored(docs.select("doc_id", "text").mapInArrow(_store, "doc_id long, n_bytes long, html string, digest string, media binary"), name)


_FACTS = "digest string, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def _facts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for digest, media in zip(batch.column("digest"), batch.column("media"), strict=True):
            data = media.as_py()
            payload = decode_png(data)
            rows.append((digest.as_py(), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-WIDTH:]), len(data), hashlib.sha256(data).hexdigest(), feature(np.frombuffer(payload, np.uint8))))
        columns = list(zip(*rows, strict=True)) or [[]] * 7
        kinds = [pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], [f.split()[0] for f in _FACTS.split(", ")])


def media_facts(store: DataFrame) -> DataFrame:
    """Facts of each digest, from the stored bytes. Copies written by other tasks meet in a partial aggregate."""
    facts = store.where("media IS NOT NULL").select("digest", "media").mapInArrow(_facts, _FACTS)
    rest = [c for c in facts.columns if c != "digest"]
    return facts.groupBy("digest").agg(*(F.first(c).alias(c) for c in rest))


def resolve(sequences: DataFrame, facts: DataFrame) -> DataFrame:
    """Media pieces with their facts, joined by digest; positions and captions stay with them."""
    return sequences.where("kind = 'media'").drop("text").join(facts, "digest", "left")


def op6_interleaved_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = store_media(table(spark, sf_dir, "documents"))
    media = resolve(interleaved(store, carry=("n_bytes",)), media_facts(store))
    return media.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "position", "caption")
