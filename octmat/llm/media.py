"""Interleaved document sequences with media columns.

Pages are parsed into ordered items: text, or a reference to a medium with its caption.
A medium is stored once or more under the SHA-256 of its payload; a join by that digest resolves
the references, and position and caption stay with the item. Payloads stay in the media
table, which is read back; only digests and measures go through the shuffle.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from octmat.sources.shared import table, written

#: Bytes of a stored row of 64 pixels of 3 samples of 8 bits.
ROW = 192
PNG = b"\x89PNG\r\n\x1a\n"
STEP = 256
ITEM = "array<struct<pos:int,kind:string,text:string,digest:string,caption:string>>"
SCHEME = "sha256:"
#: Elements within a line of text (HTML): fixed values. All others end a word.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
#: Elements whose text isn't shown. The text of the first two ends with them only; the others hide nothing if they never end.
HIDDEN = ("script", "style", "template", "noscript")


def padded(text: bytes) -> bytes:
    """Spaces up to a positive multiple of ROW."""
    return text.ljust(max(ROW, -(-len(text) // ROW) * ROW), b" ")


def to_png(payload: bytes) -> bytes:
    """The payload's bytes as the samples of an 8-bit RGB image of 64 pixels a row, losslessly."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, ROW)
    raw = np.zeros((len(rows), ROW + 1), np.uint8)  # each row begins with its filter's number, 0: none
    raw[:, 1:] = rows

    def chunk(name: bytes, data: bytes) -> bytes:
        return struct.pack(">I", len(data)) + name + data + struct.pack(">I", zlib.crc32(name + data))

    return PNG + chunk(b"IHDR", struct.pack(">IIBBBBB", ROW // 3, len(rows), 8, 2, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(raw.tobytes(), 1)) + chunk(b"IEND", b"")


def from_png(media: bytes) -> bytes:
    """The samples of an image that to_png has made; ValueError for any other."""
    if media[:8] != PNG:
        raise ValueError("not a PNG")
    at, data = 8, b""
    while at < len(media):
        n, name = struct.unpack(">I4s", media[at : at + 8])
        body = media[at + 8 : at + 8 + n]
        if zlib.crc32(name + body) != struct.unpack(">I", media[at + 8 + n : at + 12 + n])[0]:
            raise ValueError("a chunk is damaged")
        data += body if name == b"IDAT" else b""
        at += 12 + n
    raw = np.frombuffer(zlib.decompress(data), np.uint8).reshape(-1, ROW + 1)
    if raw[:, 0].any():
        raise ValueError("a row is filtered")
    return raw[:, 1:].tobytes()


def feature(payload: bytes) -> str:
    """Rows, mean and spread of the samples in thousandths, and a 64-bit mark of where neighbouring cells of an 8 by 9 grid rise."""
    x = np.frombuffer(payload, np.uint8).astype(np.int64)
    n, total = len(x), int(x.sum())
    spread = (int((x * x).sum()) * n - total * total) * 1000 // (n * n)
    cells = np.add.reduceat(x, np.arange(72) * n // 72) * 72 // n
    rise = np.packbits(np.diff(cells.reshape(8, 9), axis=1) > 0).tobytes().hex()
    return f"png64x{n // ROW}:mean={total * 1000 // n}:var={spread}:rise={rise}"


class _Reader(HTMLParser):
    """Collects text and media references in the order of the page."""

    def __init__(self, hidden: tuple[str, ...] = HIDDEN):
        super().__init__(convert_charrefs=True)
        self.items: list[dict] = []
        self.words: list[str] = []
        self.hides = hidden
        self.hidden: list[str] = []
        self.caption: list[str] | None = None
        self.figure: list[int] | None = None

    def flush(self):
        text = " ".join("".join(self.words).split())
        self.words = []
        if text:
            self.add("text", text, None, None)

    def add(self, kind, text, digest, caption):
        self.items.append({"pos": len(self.items), "kind": kind, "text": text, "digest": digest, "caption": caption})

    def end_caption(self):
        if self.caption is None:
            return
        said, self.caption = " ".join("".join(self.caption).split()), None
        if self.figure:
            for i in self.figure:
                self.items[i]["caption"] = said or self.items[i]["caption"]
        elif said:  # a caption of nothing is text
            self.add("text", said, None, None)

    def end_figure(self):
        self.end_caption()
        self.flush()
        self.figure = None

    def space(self):
        (self.words if self.caption is None else self.caption).append(" ")

    def handle_starttag(self, tag, attrs):
        if tag in self.hides:
            self.hidden.append(tag)
            self.space()
        elif self.hidden:
            return
        elif tag == "figure":
            self.end_figure()
            self.figure = []
        elif tag == "figcaption":
            self.end_caption()
            self.flush()
            self.caption = []
        elif tag in ("img", "audio", "video", "source"):
            at = dict(attrs)
            src = at.get("src") or ""
            if src:
                self.flush()
                if self.figure is not None:
                    self.figure.append(len(self.items))
                self.add("media", src, src.removeprefix(SCHEME) if src.startswith(SCHEME) else None, at.get("alt"))
        elif tag not in INLINE:
            self.space()

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag in self.hides:  # <template/> hides nothing
            self.handle_endtag(tag)

    def handle_endtag(self, tag):
        if tag in self.hides:
            if tag in self.hidden:
                del self.hidden[len(self.hidden) - 1 - self.hidden[::-1].index(tag) :]
        elif self.hidden:
            return
        elif tag == "figcaption":
            self.end_caption()
        elif tag == "figure":
            self.end_figure()
        elif tag not in INLINE:
            self.space()

    def handle_data(self, data):
        if not self.hidden:
            (self.words if self.caption is None else self.caption).append(data)


def parse(html: str | None) -> list[dict]:
    """Ordered items of a page; none for a null or empty one. A figure's caption belongs to all its media, or is text if it has none."""
    hidden = HIDDEN
    while True:
        reader = _Reader(hidden)
        reader.feed(html or "")
        reader.close()
        open_ = [t for t in reader.hidden if t not in HIDDEN[:2]]
        if not open_:
            reader.end_figure()
            return reader.items
        hidden = tuple(t for t in hidden if t not in open_)


def sequences(pages: DataFrame, column: str = "html") -> DataFrame:
    """``pages`` with ``items``, the ordered sequence parsed from ``column`` (replaces a column of that name).

    A null or empty page has no items, and a page of any length is parsed whole. Repeated rows are parsed alike; an empty table gives an empty result.
    """
    pages = pages.drop("items")
    at = pages.columns.index(column)
    names = [*pages.columns, "items"]
    kind = T._parse_datatype_string(ITEM)

    def run(batches):
        from pyspark.sql.pandas.types import to_arrow_type

        for whole in batches:
            for i in range(0, whole.num_rows, STEP):
                b = whole.slice(i, STEP)
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array([parse(x) for x in b.column(at).to_pylist()], to_arrow_type(kind))], names)

    return pages.mapInArrow(run, T.StructType([*pages.schema.fields, T.StructField("items", kind)]))


def store(texts: DataFrame, column: str = "text") -> DataFrame:
    """A written table (digest, media) of the payloads of ``column``; a task stores a payload that it meets again only once."""
    at = texts.columns.index(column)

    def run(batches):
        met: set[bytes] = set()
        for whole in batches:
            for i in range(0, whole.num_rows, STEP):
                digests, media = [], []
                for x in whole.column(at).slice(i, STEP).cast(pa.binary()).to_pylist():
                    payload = padded(x or b"")
                    key = hashlib.sha256(payload).digest()
                    if key not in met:
                        if len(met) < 500_000:  # only saves storing it twice
                            met.add(key)
                        digests.append(key.hex()), media.append(to_png(payload))
                yield pa.RecordBatch.from_arrays([pa.array(digests, pa.string()), pa.array(media, pa.binary())], ["digest", "media"])

    return written(texts.mapInArrow(run, "digest string, media binary"), "media")


MEASURES = "digest string, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def measured(media: DataFrame) -> DataFrame:
    """One row a digest: what its stored form holds, read back, and the features of that."""

    def run(batches):
        for whole in batches:
            for i in range(0, whole.num_rows, STEP):
                b = whole.slice(i, STEP)
                rows = []
                for digest, stored in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                    payload = from_png(stored)
                    rows.append((digest, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(stored), hashlib.sha256(stored).hexdigest(), feature(payload)))
                columns = list(zip(*rows, strict=True)) or [()] * 7
                types = [pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], [x.split()[0] for x in MEASURES.split(", ")])

    found = media.select("digest", "media").mapInArrow(run, MEASURES)
    return found.groupBy("digest").agg(*[F.min(c).alias(c) for c in found.columns[1:]])


FIELDS = ("pos", "kind", "text", "digest", "caption")


def resolve(pages: DataFrame, media: DataFrame) -> DataFrame:
    """Each item of ``pages`` (with ``items``) as a row: the page's other columns, the item's FIELDS, and the columns of its medium.

    ``media`` has one row a digest. Text items and references that nothing resolves keep null media columns, so no
    position is lost; a page without items keeps one row with null FIELDS. Columns of the pages that bear the name of a field or of a
    medium's column are replaced. Repeated pages give repeated rows; empty tables give empty results.
    """
    taken = {*FIELDS, *(c.lower() for c in media.columns), "items"}
    page = F.struct(*[F.col(f"`{c}`") for c in pages.columns if c.lower() not in taken])
    rows = pages.select(page.alias("page"), F.explode_outer("items").alias("item")).select("page", "item.*")
    rows = rows.join(media, "digest", "left")
    return rows.select("page.*", *FIELDS, *[F.col(f"`{c}`") for c in media.columns if c != "digest"])


def document_pages(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, html): a page for each document with a figure that refers to its payload by digest.

    A null text counts as an empty one; repeated rows make repeated pages.
    """

    def run(batches):
        for whole in batches:
            for i in range(0, whole.num_rows, STEP):
                b = whole.slice(i, STEP)
                texts = [x or b"" for x in b.column(1).cast(pa.binary()).to_pylist()]
                html = [f'<article><p>document</p><figure><img src="{SCHEME}{hashlib.sha256(padded(x)).hexdigest()}"><figcaption>{len(x)} bytes</figcaption></figure></article>' for x in texts]
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(x) for x in texts], pa.int64()), pa.array(html)], ["doc_id", "n_bytes", "html"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_bytes long, html string")


def op6(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    media = measured(store(docs.select("text")))
    rows = resolve(sequences(document_pages(docs)).drop("html"), media).where(F.col("kind") == "media")
    return rows.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "pos", "caption")
