"""Interleaved document sequences: HTML to ordered text and media-reference structs, with payloads resolved by digest.

`parse_sequences` turns HTML into an ordered array of items; `media_store` writes payloads once as 8-bit greyscale PNG
(64 samples a row, lossless), keyed by SHA-256; `read_store` reads the stored bytes back, decodes them and computes
features; `resolve` joins references to the store by digest, and `reassemble` puts items back in page order.

A figure's caption, before or after its media and of any number of blocks, goes to all media of the figure; outside a figure it is text.
References are those of `src`, else of `data-src` or the first of `srcset`, of `poster` (an item of its own) and of an object's `data`.

Nulls: null HTML is an empty sequence, a null payload is empty (one row of 64 zero samples); a reference whose digest the
store lacks keeps null payload columns. Repeated rows stay repeated. Columns of the input whose names an output column takes are kept with `_in`
after them. A hot digest is one row in the store, so the digest join
has its skew on the reference side only, where adaptive execution can split it; payload bytes never take part in a shuffle.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import aside, fresh_path, staged

ITEM = "struct<pos:int,kind:string,text:string,ref:string,caption:string>"
ROW = 64
PNG_HEAD = b"\x89PNG\r\n\x1a\n"
MEDIA_TAGS = {"img", "video", "audio", "source", "embed", "object"}
SILENT = {"script", "style", "template", "noscript", "title"}
BLOCKS = {"p", "div", "li", "h1", "h2", "h3", "h4", "h5", "h6", "td", "th", "section", "article", "blockquote", "pre", "figure", "figcaption", "br"}
FIELDS = ["pos", "kind", "text", "ref", "caption"]


class _Figure:
    """The numbers of a figure's media, and its caption's blocks."""

    def __init__(self) -> None:
        self.media: list[int] = []
        self.caption: list[str] = []


class _Sequence(HTMLParser):
    """Collects blocks of text and media references in page order; a figure's caption goes to the figure's media."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.items: list[dict] = []
        self.words: list[str] = []
        self.figures: list[_Figure] = []
        self.captions = 0
        self.silent: list[str] = []

    def flush(self) -> None:
        text = " ".join("".join(self.words).split())
        self.words = []
        if not text:
            return
        if self.captions and self.figures:
            self.figures[-1].caption.append(text)
        else:
            self.items.append({"kind": "text", "text": text, "ref": None, "caption": None})

    def refer(self, kind: str, ref: str, alt: str | None) -> None:
        for figure in self.figures[-1:]:
            figure.media.append(len(self.items))
        self.items.append({"kind": kind, "text": None, "ref": ref, "caption": alt})

    def shut_figure(self) -> None:
        figure = self.figures.pop()
        if figure.caption:
            for i in figure.media:
                self.items[i]["caption"] = " ".join(figure.caption)
            if not figure.media:
                self.items.append({"kind": "text", "text": " ".join(figure.caption), "ref": None, "caption": None})

    def handle_starttag(self, tag, attrs):
        if tag == "body":
            self.silent = []
        if tag in SILENT:
            self.flush()
            self.silent.append(tag)
        if self.silent:
            return
        if tag in BLOCKS or tag in MEDIA_TAGS:
            self.flush()
        if tag == "figure":
            self.figures.append(_Figure())
        elif tag == "figcaption":
            self.captions += 1
        elif tag in MEDIA_TAGS:
            own = dict(attrs)
            first = (own.get("srcset") or own.get("data-srcset") or "").split(",")[0].split()
            ref = own.get("data") if tag == "object" else own.get("src") or own.get("data-src") or (first[0] if first else None)
            if ref:
                self.refer(tag, ref, own.get("alt"))
            if own.get("poster"):
                self.refer("poster", own["poster"], own.get("alt"))

    def handle_endtag(self, tag):
        if tag in self.silent:
            while self.silent.pop() != tag:
                pass
            return
        if self.silent:
            return
        if tag in BLOCKS:
            self.flush()
        if tag == "figcaption":
            self.captions = max(0, self.captions - 1)
        elif tag == "figure" and self.figures:
            self.shut_figure()
            self.captions = 0 if not self.figures else self.captions

    def handle_data(self, data):
        if not self.silent:
            self.words.append(data)

    def finished(self) -> list[dict]:
        self.close()
        self.flush()
        while self.figures:
            self.shut_figure()
        return self.items


def parse_items(page: str | None) -> list[dict]:
    p = _Sequence()
    p.feed(page or "")
    return [{"pos": i, **x} for i, x in enumerate(p.finished())]


def parse_sequences(pages: DataFrame, html: str = "html") -> DataFrame:
    """pages without the HTML column, plus `items`: array of (pos, kind, text, ref, caption) in page order."""
    pages = pages if html == "items" else aside(pages, ["items"])

    @F.pandas_udf(f"array<{ITEM}>")
    def items(part: pd.Series) -> pd.Series:
        return pd.Series([parse_items(x) for x in part], dtype=object)

    return pages.select(*[c for c in pages.columns if c != html], items(F.col(html)).alias("items"))


def padded(payload: Column, unit: int = ROW) -> Column:
    """payload (binary) with zero bytes appended up to a positive multiple of unit."""
    n = F.greatest(F.lit(1), F.ceil(F.octet_length(payload) / unit)) * unit
    return F.rpad(payload, n.cast("int"), F.lit(b"\x00"))


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def png_of(payload: bytes, level: int = 4) -> bytes:
    """payload, of a positive multiple of 64 bytes, as a greyscale 8-bit PNG of 64 columns."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, ROW)
    lines = np.zeros((len(rows), ROW + 1), np.uint8)
    lines[:, 1:] = rows
    return PNG_HEAD + _chunk(b"IHDR", struct.pack(">IIBBBBB", ROW, len(rows), 8, 0, 0, 0, 0)) + _chunk(b"IDAT", zlib.compress(lines, level)) + _chunk(b"IEND", b"")


def samples_of(png: bytes) -> bytes:
    """The samples of a PNG that png_of made; checks each chunk."""
    if not png.startswith(PNG_HEAD):
        raise ValueError("not a PNG")
    at, data, width, height = len(PNG_HEAD), [], 0, 0
    while at < len(png):
        n, kind = struct.unpack(">I4s", png[at : at + 8])
        body = png[at + 8 : at + 8 + n]
        if zlib.crc32(kind + body) != struct.unpack(">I", png[at + 8 + n : at + 12 + n])[0]:
            raise ValueError("damaged chunk")
        if kind == b"IHDR":
            width, height = struct.unpack(">II", body[:8])
        elif kind == b"IDAT":
            data.append(body)
        at += 12 + n
    lines = np.frombuffer(zlib.decompress(b"".join(data)), np.uint8).reshape(height, width + 1)
    if lines[:, 0].any():
        raise ValueError("only unfiltered scan lines are written here")
    return lines[:, 1:].tobytes()


def feature_of(samples: bytes) -> str:
    """Mean, deviation and byte entropy of the samples, and a 64-bit average hash over 64 equal bands."""
    x = np.frombuffer(samples, np.uint8)
    p = np.bincount(x, minlength=256)
    p = p[p > 0] / len(x)
    mean = x.mean()
    bits = x.reshape(64, -1).mean(axis=1) > mean
    return f"mean={mean:.4f};std={x.std():.4f};entropy={abs(float(-(p * np.log2(p)).sum())):.4f};ahash={np.packbits(bits).tobytes().hex()}"


def media_store(payloads: DataFrame, digest: str = "digest", payload: str = "payload") -> DataFrame:
    """Writes (digest, media) to the shared folder and returns the written table. A task stores a digest once; copies of one
    payload in different tasks may be stored more than once, as equal bytes."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: set[bytes] = set()
        for part in parts:
            keys, media = [], []
            for k, b in zip(part["d"], part["p"], strict=True):
                if k not in seen:
                    seen.add(k)
                    keys.append(k)
                    media.append(png_of(bytes(b)))
            yield pd.DataFrame({"digest": keys, "media": media})

    spark = payloads.sparkSession
    out = payloads.select(F.col(digest).alias("d"), F.col(payload).alias("p")).mapInPandas(run, "digest string, media binary")
    path = fresh_path(spark, "media")
    out.write.option("compression", "uncompressed").option("parquet.page.size", 1 << 20).parquet(path)
    return spark.read.schema("digest string, media binary").parquet(path)


def read_store(store: DataFrame) -> DataFrame:
    """One row a digest: what the stored bytes hold, after decoding them and checking the digest against the samples."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            rows = []
            for digest, png in zip(part["digest"], part["media"], strict=True):
                png = bytes(png)
                samples = samples_of(png)
                found = hashlib.sha256(samples).hexdigest()
                if found != digest:
                    raise ValueError("the stored media does not match its digest")
                rows.append((digest, len(samples), found, zlib.crc32(samples[-ROW:]), len(png), hashlib.sha256(png).hexdigest(), feature_of(samples)))
            yield pd.DataFrame(rows, columns=["digest", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    each = store.mapInPandas(run, "digest string, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
    # Staged, so that a join on the digest is dealt for itself and a hot digest's references can be split.
    return staged(each.groupBy("digest").agg(*(F.first(c).alias(c) for c in each.columns if c != "digest")), "features")


def resolve(sequences: DataFrame, media: DataFrame, scheme: str = "sha256:") -> DataFrame:
    """One row an item: the columns of sequences but `items`, those of the item, and those of media where `ref` is scheme plus a
    stored digest (else null)."""
    sequences = aside(sequences, [*FIELDS, *media.columns])
    kept = [c for c in sequences.columns if c != "items"]
    items = sequences.select(*kept, F.explode_outer("items").alias("item")).select(*kept, "item.*")
    wanted = F.when(F.col("ref").startswith(scheme), F.substring("ref", len(scheme) + 1, 64))
    return items.withColumn("digest", wanted).join(media, "digest", "left")


def reassemble(items: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """Items of each key as one array again, in position order, so that captions and payload columns stay aligned."""
    return items.groupBy(key).agg(F.array_sort(F.collect_list(F.struct("pos", *columns))).alias("items"))
