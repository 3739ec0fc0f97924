"""Interleaved document sequences with media references.

HTML is parsed into an ordered sequence of text and media structs (position, kind, text, digest,
caption). Payloads live in a media store in the shared folder, keyed by the sha256 of the payload;
a join on the digest resolves references, and positions and captions stay with their reference.

The stored form is a lossless 8-bit greyscale PNG of 192 samples a line: a payload is padded with
spaces to a positive multiple of 192 bytes, so every byte is one sample.

Scale: payloads are written once, by the task that reads them, and never shuffled; only digests,
ids and features move. References to one digest travel as lists, one a batch, so that a payload
that a third of all documents share meets its features in a few rows. The features table is
aggregated by digest before the join.

Defined results: null text or html counts as empty; an empty text is one line of spaces; an empty
page has no item; a reference whose payload is missing keeps null features (the join is outer);
the same payload stored twice counts once; repeated rows give repeated results; a media element
without src or with any other than a sha256 reference keeps a null digest; very long texts are one payload and as many
items as they have lines; ties can't arise, as items keep the order of the page; other columns are not read.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections.abc import Iterator
from html import escape
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowmeet.llm.common import written

WIDTH = 192
MEDIA_TAGS = {"img": "image", "video": "video", "audio": "audio"}
BREAKS = {"p", "div", "br", "li", "ul", "ol", "h1", "h2", "h3", "h4", "h5", "h6", "tr", "table", "article", "section", "figure", "blockquote", "pre", "nav", "header", "footer", "body", "html"}
SILENT = {"script", "style", "noscript", "template", "head"}
_DIGEST = re.compile(r"sha256:([0-9a-f]{64})$")

ITEM = "struct<position: int, kind: string, text: string, digest: string, caption: string>"


class _Interleaver(HTMLParser):
    """Collects text runs and media references in document order; a figcaption becomes its figure's caption."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.items: list[dict] = []
        self.run: list[str] = []
        self.silent: list[str] = []
        self.figures: list[list[int]] = []
        self.caption: list[str] | None = None
        self.early: str | None = None

    def flush(self) -> None:
        said = " ".join("".join(self.run).split())
        self.run = []
        if said:
            self.items.append({"kind": "text", "text": said, "digest": None, "caption": None})

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if self.silent or tag in SILENT:
            if tag in SILENT:
                self.silent.append(tag)
            return
        if tag in MEDIA_TAGS:
            self.flush()
            found = dict(attrs)
            digest = _DIGEST.match((found.get("src") or "").strip())
            self.items.append({"kind": MEDIA_TAGS[tag], "text": None, "digest": digest and digest[1], "caption": found.get("alt") or None})
            if self.figures:
                self.figures[-1].append(len(self.items) - 1)
                if self.early:
                    self.items[-1]["caption"] = self.early
        elif tag == "figcaption":
            self.flush()
            self.caption = []
        elif tag in BREAKS:
            self.flush()
            if tag == "figure":
                self.figures.append([])

    def handle_startendtag(self, tag: str, attrs: list) -> None:
        self.handle_starttag(tag, attrs)
        if tag in SILENT:
            self.handle_endtag(tag)

    def handle_endtag(self, tag: str) -> None:
        if self.silent:
            if tag == self.silent[-1]:
                self.silent.pop()
            return
        if tag == "figcaption" and self.caption is not None:
            said = " ".join("".join(self.caption).split())
            self.caption = None
            if self.figures and self.figures[-1]:
                for i in self.figures[-1]:
                    self.items[i]["caption"] = said or self.items[i]["caption"]
            elif self.figures and said:  # before its media: kept until the figure's first one comes
                self.early = said
            elif said:
                self.items.append({"kind": "text", "text": said, "digest": None, "caption": None})
        elif tag == "figure" and self.figures:
            self.flush()
            if self.early and not self.figures[-1]:
                self.items.append({"kind": "text", "text": self.early, "digest": None, "caption": None})
            self.early = None
            self.figures.pop()
        elif tag in BREAKS:
            self.flush()

    def handle_data(self, data: str) -> None:
        if not self.silent:
            (self.run if self.caption is None else self.caption).append(data)


def interleave(html: str | None) -> list[dict]:
    """Text and media items in document order, numbered from 0."""
    parser = _Interleaver()
    parser.feed(html or "")
    parser.close()
    if parser.caption is not None:  # never closed
        parser.run += parser.caption
    parser.flush()
    return [{"position": i, **item} for i, item in enumerate(parser.items)]


def to_png(payload: bytes) -> bytes:
    """Greyscale, 8 bits, WIDTH samples a line; the length must be a positive multiple of WIDTH."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    lines = np.zeros((len(rows), WIDTH + 1), np.uint8)  # filter 0 before each line
    lines[:, 1:] = rows

    def part(kind: bytes, body: bytes) -> bytes:
        return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))

    head = struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)
    return b"\x89PNG\r\n\x1a\n" + part(b"IHDR", head) + part(b"IDAT", zlib.compress(lines.tobytes(), 1)) + part(b"IEND", b"")


def from_png(stored: bytes) -> bytes:
    """The samples of a picture that to_png made; checks signature, checksums and shape."""
    if stored[:8] != b"\x89PNG\r\n\x1a\n":
        raise ValueError("not a PNG")
    at, data, shape = 8, [], None
    while at < len(stored):
        (n,) = struct.unpack(">I", stored[at : at + 4])
        kind, body = stored[at + 4 : at + 8], stored[at + 8 : at + 8 + n]
        if zlib.crc32(kind + body) != struct.unpack(">I", stored[at + 8 + n : at + 12 + n])[0]:
            raise ValueError("checksum differs")
        if kind == b"IHDR":
            shape = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            data.append(body)
        at += 12 + n
    if shape is None or shape[2:] != (8, 0, 0, 0, 0):
        raise ValueError("not 8-bit greyscale")
    lines = np.frombuffer(zlib.decompress(b"".join(data)), np.uint8).reshape(shape[1], shape[0] + 1)
    if lines[:, 0].any():
        raise ValueError("filtered lines")
    return lines[:, 1:].tobytes()


def pad(raw: bytes) -> bytes:
    return raw + b" " * (WIDTH - len(raw) % WIDTH if len(raw) % WIDTH or not raw else 0)


def features(samples: bytes) -> str:
    """Shape, mean, deviation and an 8-cell grid of mean levels, each as a fixed-point number."""
    rows = np.frombuffer(samples, np.uint8)
    total, squares, n = int(rows.sum(dtype=np.int64)), int((rows.astype(np.int64) ** 2).sum()), len(rows)
    columns = rows.reshape(-1, 8, WIDTH // 8).sum(axis=(0, 2), dtype=np.int64) * 8
    variance = max(0, squares * n - total * total)
    return f"{n // WIDTH}x{WIDTH};m{total * 1000 // n};v{variance * 100 // (n * n)};" + ",".join(str(int(c) * 10 // n) for c in columns)


STORE = "digest string, media binary, refs array<struct<doc_id: long, n_bytes: long, position: int, caption: string, n_items: int, n_texts: int, texts_crc32: long>>"
FEATURES = "digest string, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def page_of(doc_id: int | None, text: str, digest: str) -> str:
    """A document as a page: its lines as paragraphs, and its payload as a figure in their midst, with a caption of its own."""
    lines = text.split("\n")
    shown = [f"<p>{escape(line, quote=False)}</p>" for line in lines]
    caption = f"document {doc_id}: {len(lines)} lines, {len(text.split())} words"
    shown.insert((len(lines) + 1) // 2, f'<figure><img src="sha256:{digest}"><figcaption>{caption}</figcaption></figure>')
    return f"<article>{''.join(shown)}</article>"


def reference(doc_id: int | None, raw: bytes, digest: str) -> tuple[str, dict] | None:
    """What parsing a document's page says of its media: (digest, reference with the item's place among all items)."""
    items = interleave(page_of(doc_id, raw.decode("utf-8", "replace"), digest))
    texts = [item["text"] for item in items if item["kind"] == "text"]
    for item in items:
        if item["digest"]:
            return item["digest"], {"doc_id": doc_id, "n_bytes": len(raw), "position": item["position"], "caption": item["caption"],
                                    "n_items": len(items), "n_texts": len(texts), "texts_crc32": zlib.crc32("\n".join(texts).encode())}
    return None


def store_texts(docs: DataFrame) -> DataFrame:
    """Write the media store of the documents' texts: one row a distinct payload of a batch, with the
    references that parsing the batch's pages yields."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            media: dict[str, bytes] = {}
            refs: dict[str, list] = {}
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                raw = text.as_buffer()
                raw = b"" if raw is None else raw.to_pybytes()
                digest = hashlib.sha256(payload := pad(raw)).hexdigest()
                if digest not in media:
                    media[digest] = to_png(payload)
                    refs[digest] = []
                found = reference(doc_id, raw, digest)
                if found is None:
                    raise ValueError(f"the page of document {doc_id} lost its media")
                refs[found[0]].append(found[1])
            kind = pa.list_(pa.struct([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("position", pa.int32()), ("caption", pa.string()), ("n_items", pa.int32()), ("n_texts", pa.int32()), ("texts_crc32", pa.int64())]))
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(media), pa.string()), pa.array(list(media.values()), pa.binary()), pa.array([refs[d] for d in media], kind)],
                names=["digest", "media", "refs"])

    table = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, STORE)
    return written(table, "media-store", compression="none")


def read_back(store: DataFrame) -> DataFrame:
    """Features of every stored payload, from the stored bytes alone; one row a digest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for digest, media in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                samples = from_png(media)
                found = hashlib.sha256(samples).hexdigest()
                if found != digest:
                    raise ValueError(f"payload {digest} was read back as {found}")
                rows.append((digest, len(samples), found, zlib.crc32(samples[-16:]), len(media), hashlib.sha256(media).hexdigest(), features(samples)))
            columns = list(zip(*rows, strict=True)) or [[]] * 7
            kinds = [pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True)], names=[x.split(" ")[0] for x in FEATURES.split(", ")])

    found = store.select("digest", "media").mapInArrow(run, FEATURES)
    return found.groupBy("digest").agg(*[F.min(c).alias(c) for c in found.columns if c != "digest"])


def resolve(refs: DataFrame, known: DataFrame) -> DataFrame:
    """Join references (digest, refs) with what is known of their payloads; unresolved ones keep nulls."""
    return refs.join(known, "digest", "left")


def parse_pages(pages: DataFrame) -> DataFrame:
    """page_id and its items, the general form for tables of web pages."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("position", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("digest", pa.string()), ("caption", pa.string())]))
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([interleave(h) for h in batch.column(1).to_pylist()], kind)], names=["page_id", "items"])

    return pages.select(F.col("page_id").cast("long"), F.col("html").cast("string")).mapInArrow(run, f"page_id long, items array<{ITEM}>")


def interleaved_pages(pages: DataFrame, store: DataFrame) -> DataFrame:
    """Items of pages, one row each, with their payloads' features where the store has the digest."""
    items = parse_pages(pages).select("page_id", F.explode("items").alias("item")).select("page_id", "item.*")
    return resolve(items, read_back(store)).select("page_id", "position", "kind", "text", "digest", "caption", "media_bytes", "feature")


def op6_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = store_texts(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    known = written(read_back(store), "media-features")
    found = resolve(store.select("digest", "refs"), known).select(F.explode("refs").alias("ref"), *[c for c in known.columns if c != "digest"])
    return found.select(
        "ref.doc_id", "ref.n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature",
        *[F.col(f"ref.{c}").alias(c) for c in ("position", "caption", "n_items", "n_texts", "texts_crc32")])
