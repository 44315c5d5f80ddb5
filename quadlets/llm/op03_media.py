"""Media columns: documents as interleaved sequences of text and media references.

An HTML document is parsed into ordered items: text, or a reference to a medium with its caption. A reference names its
payload by digest (``media:sha256:<hex>``), so a payload is stored once per writing task however many documents show
it, and references are resolved by a join on the digest. Payloads are samples of eight bits, stored losslessly as
grey-scale PNG images of 64 columns.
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
from pyspark.sql import types as T

from quadlets.llm.common import release, safe_path

COLUMNS = 64
SCHEME = "media:sha256:"
#: Fixed values of the PNG format: file signature, and the chunk that ends a file.
PNG_SIGNATURE = bytes([0x89, 0x50, 0x4E, 0x47, 0x0D, 0x0A, 0x1A, 0x0A])

ITEM = T.StructType([T.StructField(n, t) for n, t in (("position", T.IntegerType()), ("kind", T.StringType()), ("text", T.StringType()), ("reference", T.StringType()), ("caption", T.StringType()))])
FEATURES = T.StructType([T.StructField(n, t) for n, t in (("digest", T.StringType()), ("payload_bytes", T.LongType()), ("payload_sha256", T.StringType()), ("tail_crc32", T.LongType()), ("media_bytes", T.LongType()), ("media_sha256", T.StringType()), ("feature", T.StringType()))])


def payload_of(text: bytes) -> bytes:
    """The text's bytes with zeros up to a positive multiple of the row length."""
    return text + bytes(-len(text) % COLUMNS if text else COLUMNS)


def png(payload: bytes, level: int = 6) -> bytes:
    """An 8-bit grey-scale image of 64 columns; its samples are the payload."""
    rows = len(payload) // COLUMNS
    lines = np.zeros((rows, COLUMNS + 1), np.uint8)  # a filter byte (0, none) before each row
    lines[:, 1:] = np.frombuffer(payload, np.uint8).reshape(rows, COLUMNS)

    def chunk(kind: bytes, data: bytes) -> bytes:
        return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))

    head = struct.pack(">IIBBBBB", COLUMNS, rows, 8, 0, 0, 0, 0)
    return PNG_SIGNATURE + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(lines.tobytes(), level)) + chunk(b"IEND", b"")


def samples(media: bytes) -> bytes:
    """The samples of an image that `png` wrote; checks every chunk's CRC."""
    at, data = len(PNG_SIGNATURE), b""
    if media[:at] != PNG_SIGNATURE:
        raise ValueError("not a PNG file")
    while at < len(media):
        (size,), kind = struct.unpack(">I", media[at : at + 4]), media[at + 4 : at + 8]
        body = media[at + 8 : at + 8 + size]
        if struct.unpack(">I", media[at + 8 + size : at + 12 + size])[0] != zlib.crc32(kind + body):
            raise ValueError("damaged chunk")
        data += body if kind == b"IDAT" else b""
        at += 12 + size
    lines = np.frombuffer(zlib.decompress(data), np.uint8).reshape(-1, COLUMNS + 1)
    if lines[:, 0].any():
        raise ValueError("filtered rows")
    return lines[:, 1:].tobytes()


def feature(payload: bytes) -> str:
    """Rows, sample sum, which columns are brighter than the image (64 bits), and the histogram in 16 bins."""
    x = np.frombuffer(payload, np.uint8).reshape(-1, COLUMNS)
    columns = x.sum(0, dtype=np.int64)
    bright = np.packbits(columns * COLUMNS > columns.sum()).tobytes().hex()
    bins = np.bincount(x.ravel() >> 4, minlength=16)
    return f"{len(x)};{columns.sum()};{bright};{','.join(map(str, bins.tolist()))}"


class Interleaver(HTMLParser):
    """Collects (kind, text, reference, caption) in document order."""

    HIDDEN = {"script", "style", "noscript", "template"}
    BLOCKS = {"p", "div", "br", "li", "ul", "ol", "h1", "h2", "h3", "h4", "h5", "h6", "table", "tr", "td", "th", "article", "section", "figure", "figcaption", "nav", "header", "footer", "title", "body", "html"}
    MEDIA = {"img", "video", "audio", "source", "embed"}

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.items: list[list] = []
        self.buffer: list[str] = []
        self.hidden = 0
        self.caption: list[str] | None = None
        self.figure: int | None = None

    def flush(self) -> None:
        text = " ".join("".join(self.buffer).split())
        if text:
            self.items.append(["text", text, None, None])
        self.buffer = []

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if tag in self.HIDDEN:
            self.hidden += 1
        if tag in self.BLOCKS or tag in self.MEDIA:
            self.flush()
        if tag == "figure":
            self.figure = len(self.items)
        if tag == "figcaption":
            self.caption = []
        if tag in self.MEDIA and (got := dict(attrs)).get("src"):
            self.items.append(["media", None, got["src"], got.get("alt") or None])

    def handle_endtag(self, tag: str) -> None:
        if tag in self.HIDDEN:
            self.hidden = max(0, self.hidden - 1)
        if tag == "figcaption" and self.caption is not None:
            text = " ".join("".join(self.caption).split())
            for item in self.items[self.figure or 0 :] if text and self.figure is not None else []:
                if item[0] == "media":
                    item[3] = text
            self.caption = None
        if tag == "figure":
            self.figure = None
        if tag in self.BLOCKS:
            self.flush()

    def handle_data(self, data: str) -> None:
        if not self.hidden:
            (self.buffer if self.caption is None else self.caption).append(data)


def parse(html: str | None) -> list[dict]:
    """Ordered items of a page; none for null. A caption inside a figure goes to all media of that figure."""
    if not html:
        return []
    p = Interleaver()
    p.feed(html)
    p.close()
    p.flush()
    return [{"position": i, "kind": k, "text": t, "reference": r, "caption": c} for i, (k, t, r, c) in enumerate(p.items)]


def interleave(pages: DataFrame, html: str = "html", into: str = "items") -> DataFrame:
    """pages without `html` (and without a column `into`), and the ordered items array<struct> of each page."""
    keep = [c for c in pages.columns if c not in (html, into)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("position", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("reference", pa.string()), ("caption", pa.string())]))
        for batch in batches:
            items = pa.array([parse(x) for x in batch.column(len(keep)).to_pylist()], kind)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], items], [*keep, into])

    return pages.select(*keep, html).mapInArrow(run, T.StructType([*(pages.schema[c] for c in keep), T.StructField(into, T.ArrayType(ITEM))]))


def media_features(store: DataFrame) -> DataFrame:
    """One row per digest: the stored bytes are read, decoded, checked against the digest and described."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for digest, media in zip(batch.column("digest").to_pylist(), batch.column("media").to_pylist()):
                got = samples(media)
                rows.append((digest, len(got), hashlib.sha256(got).hexdigest(), zlib.crc32(got[-COLUMNS:]), len(media), hashlib.sha256(media).hexdigest(), feature(got)))
            cols = list(zip(*rows)) or [[]] * len(FEATURES)
            yield pa.record_batch({f.name: pa.array(c, pa.int64() if f.dataType == T.LongType() else pa.string()) for f, c in zip(FEATURES, cols)})

    return store.where(F.col("media").isNotNull()).select("digest", "media").mapInArrow(run, FEATURES).dropDuplicates(["digest"])


def resolve(sequences: DataFrame, features: DataFrame, items: str = "items") -> DataFrame:
    """A row per media reference: the other columns, position, caption, reference, digest and the features of its payload.

    The join is on the digest, so the position and caption of every reference stay beside its payload. References
    that the store lacks keep null features; a digest that a third of all documents show is a skewed join, which
    adaptive execution splits. Columns of `sequences` that have a result's name are left out; repeated rows give repeated
    results; sequences that are null or have no media give no row.
    """
    made = {items, "position", "caption", "reference", *features.columns, "digest"}
    rest = [c for c in sequences.columns if c not in made]
    refs = sequences.select(*rest, F.explode(items).alias("__item")).where("__item.kind = 'media'")
    refs = refs.select(*rest, F.col("__item.position").alias("position"), F.col("__item.caption").alias("caption"), F.col("__item.reference").alias("reference"), F.expr(f"if(startswith(__item.reference, '{SCHEME}'), substr(__item.reference, {len(SCHEME) + 1}), null)").alias("digest"))
    return refs.join(features, "digest", "left")


def document_media(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, html (a heading, the payload as a figure with its caption, a line on it), digest, and the stored form.

    The stored form is null where the same batch has the digest already. Null text is empty; null and repeated doc_ids
    are rows like others; an empty table gives an empty result; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), 500):
                part = batch.slice(lo, 500)
                seen: set[str] = set()
                n, page, digest, media = [], [], [], []
                for text in part.column("text").cast(pa.large_binary()).to_pylist():
                    payload = payload_of(text or b"")
                    name = hashlib.sha256(payload).hexdigest()
                    n.append(len(text or b""))
                    page.append(f'<h1>Stored text</h1><figure><img src="{SCHEME}{name}"><figcaption>{n[-1]} bytes</figcaption></figure><p>{len(payload) // COLUMNS} rows</p>')
                    digest.append(name)
                    media.append(None if name in seen else png(payload))
                    seen.add(name)
                yield pa.record_batch({"doc_id": part.column("doc_id"), "n_bytes": pa.array(n, pa.int64()), "html": pa.array(page), "digest": pa.array(digest), "media": pa.array(media, pa.binary())})
        release()

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_bytes long, html string, digest string, media binary")


def op3_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = safe_path(spark, "media")
    document_media(spark.read.parquet(f"{sf_dir}/documents.parquet")).write.option("compression", "none").parquet(path)
    stored = spark.read.parquet(path)
    sequences = interleave(stored.select("doc_id", "n_bytes", "html"))
    return resolve(sequences, media_features(stored)).select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "position", "caption")
