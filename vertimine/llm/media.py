"""Interleaved document sequences: text and media in the order of an HTML page.

``parse_pages`` turns HTML into one array of structs (position, kind, text, digest, caption): runs of
text and references to media (``<img>``, ``<audio>``, ``<video>``, ``<source>`` whose src is
``sha256:<digest>``), each with its caption (the figure's caption, else the alt text).
``store_media`` keeps each payload once, under its digest, as a lossless 8-bit greyscale PNG.
``resolve`` joins references to the store by digest and puts what it finds back at its
position, with captions aligned.

Copies of a payload are dropped in each map task before the shuffle, so a digest that a
third of all rows hold arrives once from each task; the join on the digest reads plain
exchanges on both sides, which adaptive execution splits.

Defined results: null HTML gives an empty sequence; a digest that the store lacks stays as a reference
with a null payload; null or empty text is a payload of padding only; repeated rows get
equal rows; null doc_id is kept; a caption belongs to the innermost figure around it; text in a script, style, template or
noscript element is left out, to the end of the page if it isn't closed; further columns of the store come along, further columns of pages don't.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from html import escape
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.llm.textkit import ship, slices

WIDTH = 576
PAD = 255
SIGNATURE = b"\x89PNG\r\n\x1a\n"
SEQUENCE = "array<struct<pos:int,kind:string,text:string,digest:string,caption:string>>"


# ---------------------------------------------------------------- lossless storage

def padded(data: bytes) -> bytes:
    """Data and bytes 255 up to a positive multiple of WIDTH."""
    return data + bytes([PAD]) * (-len(data) % WIDTH or (0 if data else WIDTH))


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def encode_png(payload: bytes) -> bytes:
    """8-bit greyscale, one row for each WIDTH bytes, no filter."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    raw = np.zeros((len(rows), WIDTH + 1), np.uint8)
    raw[:, 1:] = rows
    return SIGNATURE + _chunk(b"IHDR", struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)) + _chunk(b"IDAT", zlib.compress(raw.tobytes(), 1)) + _chunk(b"IEND", b"")


def decode_png(data: bytes) -> bytes:
    """The samples of what encode_png wrote; chunk checksums are verified."""
    if data[:8] != SIGNATURE:
        raise ValueError("not a PNG")
    at, parts, width, height = 8, [], 0, 0
    while at < len(data):
        (n,), kind = struct.unpack(">I", data[at:at + 4]), data[at + 4:at + 8]
        body = data[at + 8:at + 8 + n]
        if zlib.crc32(kind + body) != struct.unpack(">I", data[at + 8 + n:at + 12 + n])[0]:
            raise ValueError("damaged chunk")
        if kind == b"IHDR":
            width, height = struct.unpack(">II", body[:8])
        elif kind == b"IDAT":
            parts.append(body)
        at += 12 + n
    raw = np.frombuffer(zlib.decompress(b"".join(parts)), np.uint8).reshape(height, width + 1)
    if raw[:, 0].any():
        raise ValueError("a filter was used")
    return raw[:, 1:].tobytes()


def feature_of(samples: bytes) -> str:
    """Mean, deviation, a 16-bin histogram and a 64-bit average hash of the picture."""
    x = np.frombuffer(samples, np.uint8)
    bins = np.bincount(x >> 4, minlength=16)
    grid = np.add.reduceat(x.reshape(-1, WIDTH).astype(np.int64), np.arange(0, WIDTH, WIDTH // 8), axis=1)
    rows = np.array_split(grid, 8)
    cell = np.array([r.mean(axis=0) if len(r) else np.zeros(8) for r in rows])
    ahash = int.from_bytes(np.packbits((cell > cell.mean()).ravel()).tobytes(), "big")
    return f"{x.mean():.6f};{x.std():.6f};{','.join(map(str, bins))};{ahash:016x}"


# ---------------------------------------------------------------- HTML

class _Reader(HTMLParser):
    MEDIA = {"img": "image", "audio": "audio", "video": "video", "source": "media"}
    SILENT = {"script", "style", "template", "noscript"}
    BLOCK = {"p", "div", "article", "section", "h1", "h2", "h3", "h4", "h5", "h6", "li", "ul", "ol", "table", "tr", "td", "br", "figure", "figcaption", "blockquote", "pre", "body", "html", "nav", "footer", "header", "title"}

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.out: list[dict] = []
        self.text: list[str] = []
        self.caption: list[str] | None = None
        self.figures: list[list[int]] = []
        self.silent = 0

    def flush(self) -> None:
        text = "".join(self.text).strip()
        self.text = []
        if text:
            self.out.append({"kind": "text", "text": text, "digest": None, "caption": None})

    def handle_starttag(self, tag, attrs):
        if tag in self.SILENT:
            self.silent += 1
        if tag in self.BLOCK or tag in self.MEDIA:
            self.flush()
        if tag == "figure":
            self.figures.append([])
        elif tag == "figcaption":
            self.caption = []
        elif tag in self.MEDIA:
            a = dict(attrs)
            src = a.get("src") or ""
            if src.startswith("sha256:"):
                if self.figures:
                    self.figures[-1].append(len(self.out))
                self.out.append({"kind": self.MEDIA[tag], "text": None, "digest": src[7:].lower(), "caption": a.get("alt")})

    def handle_endtag(self, tag):
        if tag in self.SILENT and self.silent:
            self.silent -= 1
        if tag == "figcaption" and self.caption is not None:
            said = "".join(self.caption).strip()
            self.caption = None
            for i in self.figures[-1] if self.figures else ():
                self.out[i]["caption"] = said
        elif tag == "figure":
            del self.figures[-1:]
        if tag in self.BLOCK:
            self.flush()

    def handle_data(self, data):
        if not self.silent:
            (self.text if self.caption is None else self.caption).append(data)


def parse_html(html: str | None) -> list[dict]:
    """The page's text runs and media references in order, numbered from 0."""
    r = _Reader()
    r.feed(html or "")
    r.close()
    r.flush()
    return [{"pos": i, **x} for i, x in enumerate(r.out)]


def _parse(key: str):
    kind = pa.list_(pa.struct([("pos", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("digest", pa.string()), ("caption", pa.string())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "html"):
                yield pa.record_batch({key: part.column(key), "sequence": pa.array([parse_html(x) for x in part.column("html").to_pylist()], kind)})

    return run


def parse_pages(pages: DataFrame, key: str) -> DataFrame:
    """(key, sequence) of pages (key, html)."""
    ship(pages.sparkSession)
    return pages.select(key, F.col("html").cast("string").alias("html")).mapInArrow(_parse(key), f"{key} {pages.schema[key].dataType.simpleString()}, sequence {SEQUENCE}")


# ---------------------------------------------------------------- store and join

def _payloads(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen: set[bytes] = set()
    for batch in batches:
        for part in slices(batch):
            digest, media = [], []
            for text in part.column("text").to_pylist():
                payload = padded((text or "").encode())
                d = hashlib.sha256(payload)
                if d.digest() not in seen:
                    seen.add(d.digest())
                    digest.append(d.hexdigest())
                    media.append(encode_png(payload))
            yield pa.record_batch({"digest": pa.array(digest, pa.string()), "media": pa.array(media, pa.binary())})


def store_media(texts: DataFrame) -> DataFrame:
    """(digest, media): each distinct payload once."""
    ship(texts.sparkSession)
    one = texts.select(F.col("text").cast("string").alias("text")).mapInArrow(_payloads, "digest string, media binary")
    return one.groupBy("digest").agg(F.first("media").alias("media"))


def _read_back(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in slices(batch, "media"):
            rows = []
            for media in part.column("media").to_pylist():
                samples = decode_png(media)
                rows.append((len(samples), hashlib.sha256(samples).hexdigest(), zlib.crc32(samples[-32:]), len(media), hashlib.sha256(media).hexdigest(), feature_of(samples)))
            cols = list(zip(*rows)) or [()] * 6
            yield pa.record_batch({"digest": part.column("digest"), **{n: pa.array(c, t) for n, c, t in zip(READ, cols, (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()))}})


READ = ("payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")


def read_media(store: DataFrame) -> DataFrame:
    """What the stored form says when it is read back, by digest."""
    return store.mapInArrow(_read_back, "digest string, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def references(sequences: DataFrame, key: str) -> DataFrame:
    """One row for each media reference: key, pos, kind, digest, caption."""
    return sequences.select(key, F.explode(F.filter("sequence", lambda s: s["digest"].isNotNull())).alias("s")).select(key, "s.pos", "s.kind", "s.digest", "s.caption")


def resolve(sequences: DataFrame, store: DataFrame, key: str) -> DataFrame:
    """Media references with the store's columns; positions and captions as on the page."""
    return references(sequences, key).join(store, "digest", "left")


def _page(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in slices(batch):
            html = []
            for text in part.column("text").to_pylist():
                data = (text or "").encode()
                picture = f'<figure><img src="sha256:{hashlib.sha256(padded(data)).hexdigest()}" alt="payload"><figcaption>{len(data)}</figcaption></figure>'
                html.append(f"<article><p>before</p>{picture}<pre>{escape(text or '')}</pre></article>")
            yield pa.record_batch({"doc_id": part.column("doc_id"), "html": pa.array(html, pa.string())})


def op2_media_columns(spark, sf_dir: str) -> DataFrame:
    """Each document as a page: a line, one picture (its bytes, with the unpadded size as the caption), and its whole text."""
    ship(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    sequences = parse_pages(docs.mapInArrow(_page, "doc_id long, html string"), "doc_id")
    found = resolve(sequences, read_media(store_media(docs)), "doc_id")
    return found.select("doc_id", F.col("caption").cast("long").alias("n_bytes"), *READ, "digest", "pos")
