"""Interleaved document sequences: ordered text and media references, resolved by digest.

HTML is parsed into an ordered array of structs (position, kind, text, media digest, caption).  Media lie in a
store keyed by digest, in a lossless grey-scale image format; references are resolved by a join on the
digest, and positions and captions stay with their references.

Defined results: null or empty HTML has an empty sequence; a null text is an empty payload of one padded
unit; a reference without stored media keeps its place with null media; equal texts share one digest and have equal
media; repeated rows are kept.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.llm.shared import materialise
from redundancy_lens.shipping import ship

#: Bytes of a payload unit: one row of samples.
UNIT = 576
SIGNATURE = b"\x89PNG\r\n\x1a\n"
SCHEME = "digest:"

SEQUENCE = "array<struct<pos:int,kind:string,text:string,digest:string,caption:string>>"


def padded(text: bytes, unit: int = UNIT) -> bytes:
    return text + b"\xff" * (-len(text) % unit or (unit if not text else 0))


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def to_image(payload: bytes, width: int = UNIT) -> bytes:
    """An 8-bit grey-scale PNG whose samples are the payload; rows are unfiltered."""
    height = len(payload) // width
    rows = np.zeros((height, width + 1), dtype=np.uint8)
    rows[:, 1:] = np.frombuffer(payload, dtype=np.uint8).reshape(height, width)
    head = struct.pack(">IIBBBBB", width, height, 8, 0, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(rows.tobytes(), 1)) + _chunk(b"IEND", b"")


def from_image(image: bytes) -> bytes:
    """Samples of an image that :func:`to_image` made; every chunk's checksum is tested."""
    if image[:8] != SIGNATURE:
        raise ValueError("not an image of this format")
    at, width, height, data = 8, 0, 0, []
    while at < len(image):
        (size,) = struct.unpack_from(">I", image, at)
        kind, body = image[at + 4 : at + 8], image[at + 8 : at + 8 + size]
        if struct.unpack_from(">I", image, at + 8 + size)[0] != zlib.crc32(kind + body):
            raise ValueError("a chunk is damaged")
        if kind == b"IHDR":
            width, height = struct.unpack_from(">II", body)
        elif kind == b"IDAT":
            data.append(body)
        at += 12 + size
    rows = np.frombuffer(zlib.decompress(b"".join(data)), dtype=np.uint8).reshape(height, width + 1)
    if rows[:, 0].any():
        raise ValueError("a row has a filter")
    return rows[:, 1:].tobytes()


def feature_of(payload: bytes) -> str:
    """Number of rows, mean and deviation of the samples, and their counts in sixteen equal bins."""
    x = np.frombuffer(payload, dtype=np.uint8)
    counts = np.bincount(x >> 4, minlength=16)
    values = np.bincount(x, minlength=256).astype(float)
    mean = float(values @ np.arange(256) / len(x))
    spread = float(max(0.0, values @ np.arange(256) ** 2 / len(x) - mean * mean)) ** 0.5
    return f"{len(x) // UNIT}x{UNIT};{mean:.3f};{spread:.3f};" + ",".join(map(str, counts.tolist()))


class _Sequence(HTMLParser):
    """Text runs and image references in document order; a figure's caption goes to its image, else the alternative text."""

    BLOCKS = frozenset("p div li ul ol h1 h2 h3 h4 h5 h6 article section figure figcaption table tr td th nav header footer blockquote pre br".split())

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.out: list[list] = []
        self.run: list[str] = []
        self.hidden = 0
        self.caption: list[str] | None = None
        self.figure: list[int] = []

    def flush(self) -> None:
        text = " ".join("".join(self.run).split())
        self.run = []
        if text:
            self.out.append(["text", text, None, None])

    def handle_starttag(self, tag, attrs) -> None:
        if tag in ("script", "style"):
            self.hidden += 1
        if tag in self.BLOCKS:
            self.flush()
        if tag == "figure":
            self.figure = []
        if tag == "figcaption":
            self.caption = []
        if tag == "img":
            self.flush()
            a = dict(attrs)
            src = a.get("src") or ""
            self.figure.append(len(self.out))
            self.out.append(["media", None, src[len(SCHEME) :] if src.startswith(SCHEME) else src, a.get("alt")])

    def handle_endtag(self, tag) -> None:
        if tag in ("script", "style"):
            self.hidden = max(0, self.hidden - 1)
        if tag == "figcaption" and self.caption is not None:
            text = " ".join("".join(self.caption).split())
            for i in self.figure:
                self.out[i][3] = text
            self.caption = None
        if tag in self.BLOCKS:
            self.flush()

    def handle_data(self, data) -> None:
        if not self.hidden:
            (self.run if self.caption is None else self.caption).append(data)


def parse_html(html: str | None) -> list[dict]:
    parser = _Sequence()
    parser.feed(html or "")
    parser.close()
    parser.flush()
    return [{"pos": i, "kind": k, "text": t, "digest": d, "caption": c} for i, (k, t, d, c) in enumerate(parser.out)]


def sequences(pages: DataFrame, id_col: str, html_col: str = "html") -> DataFrame:
    """(id, sequence): ordered structs of each page."""
    ship(pages.sparkSession)
    source = pages.select(F.col(id_col).alias("id"), F.col(html_col).alias("html"))
    item = pa.list_(pa.struct([("pos", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("digest", pa.string()), ("caption", pa.string())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([parse_html(x.as_py()) for x in batch.column(1)], item)], names=["id", "sequence"])

    return source.mapInArrow(run, f"id {source.schema['id'].dataType.simpleString()}, sequence {SEQUENCE}")


def media_store(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(digest, n_bytes, media), written to the shared folder: each text's payload as an image, keyed by the text's digest."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lo = 0
            while lo < len(batch):
                digest, sizes, media, held = [], [], [], 0
                while lo < len(batch) and held < 8 << 20:
                    text = (batch.column(0)[lo].as_py() or "").encode("utf-8")
                    digest.append(hashlib.sha256(text).hexdigest())
                    sizes.append(len(text))
                    media.append(to_image(padded(text)))
                    held += len(text)
                    lo += 1
                yield pa.RecordBatch.from_arrays([pa.array(digest, pa.string()), pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], names=["digest", "n_bytes", "media"])

    stored = docs.select(F.col(text_col).alias("text")).mapInArrow(run, "digest string, n_bytes long, media binary")
    return materialise(stored, "media-store", compression="uncompressed")


PAYLOAD = "digest string, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def described(store: DataFrame) -> DataFrame:
    """What the stored media hold, read back: one row a digest, without the media themselves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in PAYLOAD.split(", ")]
        kinds = [pa.string() if x.endswith("string") else pa.int64() for x in PAYLOAD.split(", ")]
        for batch in batches:
            rows = []
            for digest, n, cell in zip(*(batch.column(i) for i in range(3)), strict=True):
                image = cell.as_py()
                payload = from_image(image)
                rows.append((digest.as_py(), n.as_py(), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(image), hashlib.sha256(image).hexdigest(), feature_of(payload)))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=names)

    return store.select("digest", "n_bytes", "media").mapInArrow(run, PAYLOAD).dropDuplicates(["digest"])


def resolve(found: DataFrame, media: DataFrame) -> DataFrame:
    """(id, pos, kind, text, caption, digest, and the columns of ``media``): one row an item, in its place.

    Text items need no media and do not take part in the join. ``media`` is a stored table with one row a digest, so both sides
    of the join are plain shuffles and the references of a hot digest can be split.
    """
    items = found.select("id", F.explode("sequence").alias("item")).select("id", "item.*")
    joined = items.where("kind = 'media'").join(media, "digest", "left")
    return joined.unionByName(items.where("kind <> 'media'"), allowMissingColumns=True)


def document_pages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", caption_col: str = "source") -> DataFrame:
    """(id, html): a page for each document that refers to its text's payload by digest."""
    digest = F.sha2(F.coalesce(F.col(text_col), F.lit("")).cast("binary"), 256)
    caption = F.coalesce(F.col(caption_col).cast("string"), F.lit(""))
    for sign, escape in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;"), ("\"", "&quot;")):
        caption = F.replace(caption, F.lit(sign), F.lit(escape))
    html = F.concat(F.lit(f'<article><p>Payload</p><figure><img src="{SCHEME}'), digest, F.lit('"><figcaption>'), caption, F.lit("</figcaption></figure></article>"))
    return docs.select(F.col(id_col).alias("id"), html.alias("html"))


def documents_as_media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", caption_col: str = "source") -> DataFrame:
    """Store every text as media, interleave a page a document, resolve its reference and describe what is read back."""
    media = materialise(described(media_store(docs, text_col)), "media-described")
    return resolve(sequences(document_pages(docs, id_col, text_col, caption_col), "id"), media).where("kind = 'media'")
