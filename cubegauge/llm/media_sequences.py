"""Interleaved document sequences: ordered text and media references from HTML, resolved by content digest.

A page parses into one ordered sequence of text pieces and media references. References name their payload by the
digest of its stored form; a join on the digest attaches whatever a media store knows of it (the stored bytes, or
features read from them), and position and caption stay with the reference. Stored media here are 8-bit greyscale
PNG images of 64 samples a row, which keep any bytes losslessly.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from html import escape
from html.parser import HTMLParser

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import joined_with_lookup, map_arrow, read_table, staged

ROW = 64
SCHEME = "sha256:"
_SIGNATURE = b"\x89PNG\r\n\x1a\n"
_BLOCK_TAGS = frozenset("address article aside blockquote br div dd dl dt figure figcaption footer h1 h2 h3 h4 h5 h6 header hr li main nav ol p pre section table td th tr ul title body".split())
_SILENT_TAGS = frozenset(("script", "style", "template", "noscript"))
ITEMS = "array<struct<position: int, kind: string, text: string, digest: string, caption: string>>"


# --- Stored media ---------------------------------------------------------------------------------------------------


def padded(data: bytes) -> bytes:
    """Zero bytes up to a positive multiple of a row."""
    return data + b"\0" * (-len(data) % ROW if data else ROW)


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def encode_png(samples: bytes, unpadded: int) -> bytes:
    """A greyscale PNG of the samples; its text chunk keeps the length before padding."""
    rows = len(samples) // ROW
    lines = np.zeros((rows, ROW + 1), np.uint8)
    lines[:, 1:] = np.frombuffer(samples, np.uint8).reshape(rows, ROW)
    head = struct.pack(">IIBBBBB", ROW, rows, 8, 0, 0, 0, 0)
    return _SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"tEXt", b"bytes\0%d" % unpadded) + _chunk(b"IDAT", zlib.compress(lines.tobytes(), 1)) + _chunk(b"IEND", b"")


def decode_png(media: bytes) -> tuple[bytes, int]:
    """Samples and unpadded length; ValueError where a check sum or the format is wrong."""
    if media[:8] != _SIGNATURE:
        raise ValueError("no PNG")
    at, parts, unpadded, shape = 8, [], None, None
    while at < len(media):
        (n,) = struct.unpack_from(">I", media, at)
        kind, body = media[at + 4 : at + 8], media[at + 8 : at + 8 + n]
        if struct.unpack_from(">I", media, at + 8 + n)[0] != zlib.crc32(kind + body):
            raise ValueError("chunk check failed")
        if kind == b"IHDR":
            shape = struct.unpack(">IIBBBBB", body)
        elif kind == b"tEXt" and body.startswith(b"bytes\0"):
            unpadded = int(body[6:])
        elif kind == b"IDAT":
            parts.append(body)
        at += 12 + n
    if shape is None or shape[0] != ROW or shape[2:] != (8, 0, 0, 0, 0):
        raise ValueError("unknown layout")
    lines = np.frombuffer(zlib.decompress(b"".join(parts)), np.uint8).reshape(shape[1], ROW + 1)
    if lines[:, 0].any():
        raise ValueError("unknown row filter")
    samples = lines[:, 1:].tobytes()
    return samples, len(samples) if unpadded is None else unpadded


def feature_of(samples: bytes) -> str:
    """Rows, mean, largest sample, distinct samples and entropy in bits."""
    counts = np.bincount(np.frombuffer(samples, np.uint8), minlength=256)
    n = len(samples)
    mean = float(counts @ np.arange(256)) / n
    p = counts[counts > 0] / n
    return f"rows={n // ROW};mean={mean:.4f};max={int(np.flatnonzero(counts)[-1])};distinct={len(p)};entropy={abs(float(-(p * np.log2(p)).sum())):.4f}"


def page_of(digest: str, size: int) -> str:
    """A page around one image: paragraphs before it, and a caption before or after it, as the size has it."""
    image = f'<img src="{SCHEME}{digest}" alt="">'
    caption = f"<figcaption>{escape(f'{size} bytes')}</figcaption>"
    before = "".join(f"<p>Part {i + 1}</p>" for i in range(size % 4))
    return f"<article><h1>Document</h1>{before}<figure>{caption + image if size % 2 else image + caption}</figure><p>End</p></article>"


def _store(batches: Iterator) -> Iterator:
    import pyarrow as pa

    for b in batches:
        ids, digests, media, pages, held = [], [], [], [], 0
        data = b.column(1).cast(pa.binary()).to_pylist()
        for i, text in enumerate(data):
            text = text or b""
            png = encode_png(padded(text), len(text))
            digest = hashlib.sha256(png).hexdigest()
            ids.append(i)
            digests.append(digest)
            media.append(png)
            pages.append(page_of(digest, len(text)))
            held += len(png)
            if held > 8 << 20 or i == len(data) - 1:
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(ids)), pa.array(digests), pa.array(media, pa.binary()), pa.array(pages)], names=["doc_id", "digest", "media", "html"])
                ids, digests, media, pages, held = [], [], [], [], 0


def store_texts_as_media(documents: DataFrame) -> DataFrame:
    """``(doc_id, digest, media, html)``: each text as a stored image and a page that refers to it by digest."""
    return map_arrow(documents.select("doc_id", F.col("text").alias("_text")), _store, f"doc_id {documents.schema['doc_id'].dataType.simpleString()}, digest string, media binary, html string")


def _features(batches: Iterator) -> Iterator:
    import pyarrow as pa

    names = ["digest", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
    for b in batches:
        rows = []
        for digest, media in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            samples, n = decode_png(media)
            rows.append((digest, n, len(samples), hashlib.sha256(samples).hexdigest(), zlib.crc32(samples[-ROW:]), len(media), hashlib.sha256(media).hexdigest(), feature_of(samples)))
        kinds = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows) if rows else [[]] * 8, kinds)], names=names)


def media_features(store: DataFrame) -> DataFrame:
    """One row per digest with sizes, hashes and a feature, all from the stored bytes as read back."""
    schema = "digest string, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    return map_arrow(store.select("digest", "media"), _features, schema).distinct()


# --- Sequences ------------------------------------------------------------------------------------------------------


class _Sequencer(HTMLParser):
    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.items: list[dict] = []
        self.parts: list[str] = []
        self.silent = 0
        self.caption: list[str] | None = None
        #: Of each open figure, its first item and its captions: (place among the items, text).
        self.figures: list[tuple[int, list[tuple[int, str]]]] = []

    def _add(self, kind: str, text: str | None = None, digest: str | None = None, caption: str | None = None) -> None:
        self.items.append({"kind": kind, "text": text, "digest": digest, "caption": caption})

    def _flush(self) -> None:
        text = " ".join("".join(self.parts).split())
        self.parts = []
        if text:
            self._add("text", text)

    def _end_caption(self) -> None:
        text, self.caption = " ".join("".join(self.caption or ()).split()), None
        if text and self.figures:
            self.figures[-1][1].append((len(self.items), text))
        elif text:
            self._add("text", text)

    def _end_figure(self) -> None:
        """Captions, before or after, go to the media of their figure; without any they are text where they stood."""
        first, captions = self.figures.pop()
        media = [x for x in self.items[first:] if x["kind"] == "media"]
        for x in media:
            x["caption"] = " ".join(t for _, t in captions) or x["caption"]
        if not media:
            for place, text in reversed(captions):
                self.items.insert(place, {"kind": "text", "text": text, "digest": None, "caption": None})

    def handle_starttag(self, tag, attrs):
        if tag in _SILENT_TAGS:
            self.silent += 1
        elif self.silent:
            return
        elif tag == "figcaption":
            self._flush()
            self.caption = []
        elif tag in ("img", "video", "audio", "source"):
            named = dict(attrs)
            src = named.get("src") or ""
            if src.startswith(SCHEME):
                self._flush()
                self._add("media", digest=src[len(SCHEME) :], caption=named.get("alt") or None)
        elif tag in _BLOCK_TAGS:
            self._flush()
            if tag == "figure":
                self.figures.append((len(self.items), []))

    def handle_endtag(self, tag):
        if tag in _SILENT_TAGS:
            self.silent = max(0, self.silent - 1)
        elif self.silent:
            return
        elif tag == "figcaption" and self.caption is not None:
            self._end_caption()
        elif tag == "figure":
            self._flush()
            if self.figures:
                self._end_figure()
        elif tag in _BLOCK_TAGS:
            self._flush()

    def handle_data(self, data):
        if not self.silent:
            (self.parts if self.caption is None else self.caption).append(data)

    def finish(self) -> list[dict]:
        self.close()
        if self.caption is not None:
            self._end_caption()
        self._flush()
        while self.figures:
            self._end_figure()
        return self.items


def sequence_of(html: str | None) -> list[dict]:
    """Text pieces and media references of a page, in order, with positions from 0."""
    p = _Sequencer()
    p.feed(html or "")
    return [{"position": i} | x for i, x in enumerate(p.finish())]


def _parse(batches: Iterator) -> Iterator:
    import pyarrow as pa

    kind = pa.list_(pa.struct([("position", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("digest", pa.string()), ("caption", pa.string())]))
    for b in batches:
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array([sequence_of(h) for h in b.column(1).to_pylist()], kind)], names=["row", "items"])


def parse_sequences(pages: DataFrame, keep: str | None = None) -> DataFrame:
    """Add ``items``, the ordered sequence of a page's ``html``, to every row (``row``, or its column ``keep``).

    Null and empty html give an empty sequence. Media with other sources than digests are not references.
    """
    row = (F.col(keep) if keep else F.struct("*")).alias("row")
    frame = pages.select(row, F.col("html").alias("_html"))
    return map_arrow(frame, _parse, f"row {frame.schema['row'].dataType.simpleString()}, items {ITEMS}")


def resolve(sequences: DataFrame, media: DataFrame) -> DataFrame:
    """One row per media reference: ``row, position, caption, digest`` and the media columns of that digest.

    ``media`` has one row per digest and is staged. References that it lacks keep nulls, so none is lost.
    """
    refs = sequences.select("row", F.explode("items").alias("i")).where("i.kind = 'media'")
    refs = refs.select("row", "i.position", "i.caption", "i.digest")
    width = F.lit(64)
    for f in media.schema.fields:
        kind = f.dataType.simpleString()
        width = width + (F.coalesce(F.octet_length(f.name), F.lit(0)) + 16 if kind in ("string", "binary") else F.lit(f.dataType.defaultSize() if hasattr(f.dataType, "defaultSize") else 16))
    return joined_with_lookup(refs, media, ["digest"], "left", width)


def with_payloads(sequences: DataFrame, media: DataFrame, key: str) -> DataFrame:
    """Whole sequences again, by a unique field of ``row``, each reference with its media row (``resolved``)."""
    found = resolve(sequences, media)
    rest = [c for c in media.columns if c != "digest"]
    resolved = found.groupBy(F.col(f"row.{key}").alias("_key")).agg(F.map_from_entries(F.collect_list(F.struct("position", F.struct("digest", *rest)))).alias("resolved"))
    return sequences.join(resolved, F.col(f"row.{key}") == F.col("_key"), "left").drop("_key")


def op3_interleaved_media(spark, sf_dir: str) -> DataFrame:
    stored = staged(store_texts_as_media(read_table(spark, sf_dir, "documents")), "media")
    features = staged(media_features(stored), "media-features")
    found = resolve(parse_sequences(stored.select("doc_id", "html"), keep="doc_id"), features)
    return found.select(
        F.col("row").alias("doc_id"), "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256",
        F.concat(F.lit("position="), F.col("position"), F.lit(";caption="), F.col("caption"), F.lit(";"), F.col("feature")).alias("feature"),
    )
