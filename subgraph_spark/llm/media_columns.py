"""Media columns: interleaved document sequences with payloads resolved by digest.

HTML is parsed into an ordered array of structs, text runs and media references in reading order; a
reference carries the digest of its payload and its caption (figcaption, else alt text). Payloads are written to
the shared folder as 8-bit grey images (binary PGM, 64 samples a row), each digest once per chunk of texts, by the
tasks that read the texts, so that no payload crosses the network; what is said of them comes from the bytes read
back. A digest join resolves references, so a sequence keeps its positions and captions whatever the payload table
holds. Joins are on digests with one row per digest on the payload side, and only features travel.

Defined results: null HTML gives an empty sequence; a reference whose digest is unknown stays with null
features; equal payloads share one stored form; a null text is an empty payload of 64 zero bytes.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterable, Iterator
from html import escape
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subgraph_spark.llm import textbuf
from subgraph_spark.session import stored

WIDTH = 64
SCHEME = "media:sha256:"
ITEM = "struct<position:int,kind:string,text:string,ref:string,caption:string>"
#: Elements whose content is no text, and elements that end a text run.
SKIPPED = {"script", "style", "template", "noscript"}
BREAKS = {"p", "div", "br", "li", "ul", "ol", "h1", "h2", "h3", "h4", "h5", "h6", "section", "article", "table", "tr", "td", "figure", "figcaption", "blockquote", "pre", "hr", "title"}
MEDIA = {"img", "video", "audio", "source", "embed"}


class _Reader(HTMLParser):
    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.items: list[dict] = []
        self.run: list[str] = []
        self.skip = 0
        self.figure: list[int] = []  # items of the open figure
        self.caption: list[str] | None = None

    def flush(self) -> None:
        text = " ".join("".join(self.run).split())
        self.run = []
        if text:
            self.add(kind="text", text=text)

    def add(self, kind: str, text: str | None = None, ref: str | None = None, caption: str | None = None) -> None:
        self.items.append({"position": len(self.items), "kind": kind, "text": text, "ref": ref, "caption": caption})

    def handle_starttag(self, tag, attrs):
        if tag in SKIPPED:
            self.skip += 1
        if tag in BREAKS:
            self.flush()
        if tag == "figure":
            self.figure.append(len(self.items))
        if tag == "figcaption":
            self.caption = []
        if tag in MEDIA:
            got = dict(attrs)
            if got.get("src"):
                self.flush()
                self.add("media", ref=got["src"], caption=got.get("alt") or None)

    def handle_endtag(self, tag):
        if tag in SKIPPED:
            self.skip = max(0, self.skip - 1)
        if tag == "figcaption" and self.caption is not None:
            said = " ".join("".join(self.caption).split())
            self.caption = None
            for item in self.items[self.figure[-1] if self.figure else 0 :]:
                if item["kind"] == "media" and said:
                    item["caption"] = said
        if tag in BREAKS:
            self.flush()
        if tag == "figure" and self.figure:
            self.figure.pop()

    def handle_data(self, data):
        if not self.skip:
            (self.run if self.caption is None else self.caption).append(data)


def parse(html: str | None) -> list[dict]:
    """Ordered text and media-reference structs of one page."""
    reader = _Reader()
    reader.feed(html or "")
    reader.close()
    reader.flush()
    return reader.items


def sequences(pages: DataFrame, key: str, html: str = "html") -> DataFrame:
    """Key and items, the interleaved sequence of every page."""
    kind = pages.schema[key].dataType.simpleString()
    item = pa.struct([("position", pa.int32()), *((n, pa.string()) for n in ("kind", "text", "ref", "caption"))])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "h"):
            rows = [parse(h) for h in part.column("h").to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("k"), pa.array(rows, pa.list_(item))], [key, "items"])

    return pages.select(F.col(key).alias("k"), F.col(html).alias("h")).mapInArrow(run, f"`{key}` {kind}, items array<{ITEM}>")


def padded(text: bytes) -> bytes:
    """The payload: bytes 0 appended up to a positive multiple of 64."""
    return text + b"\0" * (-len(text) % WIDTH or (WIDTH if not text else 0))


def to_image(payload: bytes) -> bytes:
    """Binary PGM with the payload as samples."""
    return b"P5\n%d %d\n255\n" % (WIDTH, len(payload) // WIDTH) + payload


def from_image(media: bytes) -> bytes:
    """Samples of a binary PGM as written by to_image."""
    magic, width, height, top, *_ = media[:64].split(maxsplit=4)
    assert magic == b"P5" and top == b"255", "not an 8-bit binary PGM"
    n = int(width) * int(height)
    return media[len(media) - n :]


def feature(payload: bytes) -> str:
    """A 64-bit average hash over a grid of 8 x 8 parts, then mean and deviation in thousandths."""
    x = np.frombuffer(payload, np.uint8).astype(np.float64)
    parts = np.add.reduceat(x, np.arange(64) * len(x) // 64) / (len(x) // 64)
    bits = int("".join("1" if v > x.mean() else "0" for v in parts), 2)
    return f"{bits:016x}:{round(x.mean() * 1000)}:{round(x.std() * 1000)}"


def store(payloads: DataFrame, text: str = "text") -> DataFrame:
    """digest, n_bytes and media as a written table; a digest may stand in it once for each chunk that holds its text."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "t"):
            raw = list(dict.fromkeys(part.column("t").to_pylist()))
            media = [to_image(padded(b)) for b in raw]
            cols = [pa.array([hashlib.sha256(b).hexdigest() for b in raw]), pa.array([len(b) for b in raw], pa.int64()), pa.array(media, pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, ["digest", "n_bytes", "media"])

    texts = payloads.select(F.coalesce(F.col(text), F.lit("")).cast("binary").alias("t"))
    return stored(texts.mapInArrow(run, "digest string, n_bytes long, media binary"), codec="zstd")


def features(media: DataFrame) -> DataFrame:
    """What the stored bytes hold, read back: one row per digest.

    Equal digests have equal bytes, so any of the stored forms tells the same.
    """
    names = ["digest", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "media"):
            stored = part.column("media").to_pylist()
            back = [from_image(m) for m in stored]
            cols = [
                part.column("digest"),
                part.column("n_bytes"),
                pa.array([len(b) for b in back], pa.int64()),
                pa.array([hashlib.sha256(b).hexdigest() for b in back]),
                pa.array([zlib.crc32(b[-WIDTH:]) for b in back], pa.int64()),
                pa.array([len(m) for m in stored], pa.int64()),
                pa.array([hashlib.sha256(m).hexdigest() for m in stored]),
                pa.array([feature(b) for b in back]),
            ]
            yield pa.RecordBatch.from_arrays(cols, names)

    found = media.mapInArrow(
        run, "digest string, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    )
    return found.groupBy("digest").agg(*(F.min(n).alias(n) for n in names[1:]))


def resolve(items: DataFrame, resolved: DataFrame, key: str) -> DataFrame:
    """Rows of all sequences in place: text items as they are, media items with what their digest resolves to."""
    flat = items.select(key, F.explode("items").alias("i")).select(key, "i.*")
    digest = F.when(F.col("ref").startswith(SCHEME), F.substring("ref", len(SCHEME) + 1, 64))
    # items without a reference get a key of their own kind, spread by position, that no digest equals
    flat = flat.withColumn("digest", F.coalesce(digest, F.concat(F.lit("-"), F.pmod(F.xxhash64(F.col(key)), F.lit(4096)).cast("string"))))
    return flat.join(resolved, "digest", "left")


def page_of(text: Column, caption: Column) -> Column:
    """A page that refers to a text's stored form, with its caption."""
    digest = F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256)
    clean = F.replace(F.replace(F.coalesce(caption, F.lit("")), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;"))
    return F.concat(F.lit(f'<article><p>payload</p><figure><img src="{SCHEME}'), digest, F.lit('"><figcaption>'), clean, F.lit("</figcaption></figure></article>"))


def page_html(text_digest: str, caption: str) -> str:
    """The same page as a plain string."""
    return f'<article><p>payload</p><figure><img src="{SCHEME}{text_digest}"><figcaption>{escape(caption, quote=False)}</figcaption></figure></article>'


def media_rows(docs: DataFrame, key: str = "doc_id", text: str = "text", caption: str = "source") -> DataFrame:
    """Every text stored, referred to from a page, and resolved again by digest: one row per text."""
    resolved = features(store(docs, text))
    pages = docs.select(key, page_of(F.col(text), F.col(caption)).alias("html"))
    rows = resolve(sequences(pages, key), resolved, key).where(F.col("kind") == "media")
    return rows.select(key, "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "position", "caption")
