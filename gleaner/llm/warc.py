"""WARC archives with per-record Zstandard frames and a shared dictionary in a leading skippable frame.

`train` builds the dictionary from a bounded sample of payloads: at most SAMPLE_RECORDS records, those with the smallest hash of
the id, and of a payload over SAMPLE_BYTES that many bytes in pieces from its whole length. Where the sample is too small to train on, its own
bytes are the dictionary (as raw content); only a table without any payload gets an empty one. `write_archives` classes records as response or revisit, writes one archive a task and
returns a manifest table; `read_archives` streams the archives back.

Files are written under a name of their own for each attempt, and only the names of attempts that ended well are in the
manifest, so lost or repeated tasks do no harm. Paths may be of any file system that pyarrow opens (file, hdfs, s3, gs).
Null payloads are empty. Rows with equal ids are records of their own, told apart by their place in the table (`common.rowed`). Of equal payloads
one record is the response: that of the largest id, null below all, and among equal ids the last by URL and place; the others revisit its id
(null if it has none). An empty table makes an empty manifest. Equal payloads group by SHA-256: hot groups only ever meet as narrow rows
(partial maximum, then a join that adaptive execution can split); payloads are not dealt at all while the revisits fit a broadcast.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterator
from urllib.parse import quote

import pandas as pd
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ROW, fitting, fresh_path, rowed, staged

SKIPPABLE = 0x184D2A5D
SAMPLE_RECORDS, SAMPLE_BYTES, DICTIONARY_BYTES = 400, 32_768, 65_536
CRLF = b"\r\n"


def pieces_of(payload: bytes, most: int = SAMPLE_BYTES, piece: int = 4096) -> list[bytes]:
    """The payload whole, or pieces at even steps over its whole length, most bytes in sum."""
    if len(payload) <= most:
        return [payload]
    n = most // piece
    return [payload[i * (len(payload) - piece) // (n - 1) :][:piece] for i in range(n)]


def train(pages: DataFrame, key: str, payload: str, records: int = SAMPLE_RECORDS) -> bytes:
    """The dictionary's bytes."""
    picked = pages.select(F.col(key).alias("k"), F.encode(F.coalesce(payload, F.lit("")), "UTF-8").alias("b")).where(F.octet_length("b") > 0)
    least = [tuple(r) for r in picked.select(F.xxhash64("k").alias("h"), "k").orderBy("h", "k").limit(records).collect()]
    if not least:
        return b""
    kept = picked.where(F.xxhash64("k") <= least[-1][0])
    # A few rows more than `records` where ids repeat; read one after the other.
    sample = sorted(x for r in kept.limit(2 * records).toLocalIterator() for x in pieces_of(bytes(r["b"])))
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, [x for x in sample if len(x) >= 64]).as_bytes()
    except zstandard.ZstdError:
        return b"".join(sample)[-DICTIONARY_BYTES:]


def opened(path: str, mode: str):
    from pyarrow import fs

    system, at = fs.FileSystem.from_uri(path)
    if mode == "r":
        return system.open_input_file(at)
    system.create_dir(at.rpartition("/")[0], recursive=True)
    return system.open_output_stream(at, compression=None)


def record(kind: str, url: str, uid: str, digest: str, length: int, body: bytes, refers: str | None) -> bytes:
    head = [
        "WARC/1.1",
        f"WARC-Type: {kind}",
        f"WARC-Record-ID: <urn:page:{uid}>",
        f"WARC-Target-URI: {url}",
        "WARC-Date: 1970-01-01T00:00:00Z",
        f"WARC-Payload-Digest: sha1:{digest}",
        f"X-Payload-Length: {length}",
        "Content-Type: text/html; charset=utf-8",
    ]
    if refers is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    head.append(f"Content-Length: {len(body)}")
    return "\r\n".join(head).encode() + CRLF + CRLF + body + CRLF + CRLF


def parsed(data: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = data.partition(CRLF + CRLF)
    lines = head.decode().split("\r\n")
    if lines[0] != "WARC/1.1":
        raise ValueError("not a WARC record")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    n = int(fields["Content-Length"])
    if rest[n:] != CRLF + CRLF:
        raise ValueError("the record's length is wrong")
    return fields, rest[:n]


def classed(rows: DataFrame, key: str, url: str, payload: str, least: int = 0) -> DataFrame:
    """(ROW, again, refers) of the revisits among rows, which have ROW: again is true, refers the id of the response."""
    body = F.encode(F.coalesce(F.col(payload), F.lit("")), "UTF-8")
    place = F.struct(F.col(key).isNotNull(), F.col(key).alias("k"), F.coalesce(url, F.lit("")), *ROW)
    narrow = rows.select(*ROW, place.alias("place"), F.sha2(body, 256).alias("strong"), F.octet_length(body).alias("length"))
    groups = narrow.where(F.col("length") >= least).groupBy("strong").agg(F.max("place").alias("last"), F.count("*").alias("copies"))
    # Staged, so that the join is dealt for itself and a hot payload's rows can be split.
    groups = staged(groups.where("copies > 1").select("strong", "last"), "copies")
    met = narrow.join(groups, "strong").where(F.col("place") < F.col("last"))
    return staged(met.select(*ROW, F.lit(True).alias("again"), F.col("last.k").alias("refers")), "revisits")


def write_archives(pages: DataFrame, key: str = "page_id", url: str = "url", payload: str = "html", least: int = 0, level: int = 6, directory: str | None = None) -> DataFrame:
    """Writes the archives and returns the manifest: (path, records, bytes), one row a file."""
    spark = pages.sparkSession
    directory = directory or fresh_path(spark, "warc")
    dictionary = train(pages, key, payload)
    pages = rowed(pages.select(F.col(key).cast("long").alias("k"), F.col(url).cast("string").alias("url"), F.coalesce(F.col(payload), F.lit("")).alias("body")))
    rows = pages.join(fitting(classed(pages, "k", "url", "body", least), 64), ROW, "left")
    # Ids go as text: pandas would make a column with nulls one of floats.
    rows = rows.select(F.col("k").cast("string").alias("k"), "url", "body", "again", F.col("refers").cast("string").alias("refers"))

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        trained = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
        packer = zstandard.ZstdCompressor(level=level, dict_data=trained, write_checksum=True)
        path, n, size, out = f"{directory}/part-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}.warc.zst", 0, 0, None
        for part in parts:
            for k, link, body, again, refers in zip(part["k"], part["url"], part["body"], part["again"], part["refers"], strict=True):
                if out is None:
                    out = opened(path, "w")
                    out.write(struct.pack("<II", SKIPPABLE, len(dictionary)) + dictionary)
                data = body.encode("utf-8")
                digest = base64.b32encode(hashlib.sha1(data).digest()).decode()
                first = None if again is None or again is pd.NA else refers or ""
                frame = packer.compress(record("response" if first is None else "revisit", quote(link or "", safe=":/?&=#%"), k or "", digest, len(data), data if first is None else b"", first))
                out.write(frame)
                n, size = n + 1, size + len(frame)
        if out is not None:
            out.close()
            yield pd.DataFrame({"path": [path], "records": [n], "bytes": [size]})

    manifest = f"{directory}/manifest"
    rows.mapInPandas(run, "path string, records long, bytes long").write.parquet(manifest)
    return spark.read.schema("path string, records long, bytes long").parquet(manifest)


def records_of(stream) -> Iterator[tuple[dict[str, str], bytes]]:
    """Records of one archive, read frame by frame in bounded memory."""
    magic, size = struct.unpack("<II", stream.read(8))
    if magic != SKIPPABLE:
        raise ValueError("the archive does not begin with a dictionary frame")
    dictionary = stream.read(size)
    trained = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
    unpacker = zstandard.ZstdDecompressor(dict_data=trained)
    rest, end = b"", False
    while True:
        if not rest and not end:
            rest = stream.read(1 << 20)
            end = not rest
        if not rest:
            return
        frame, pieces = unpacker.decompressobj(), []
        while True:
            pieces.append(frame.decompress(rest))
            if frame.eof:
                rest = frame.unused_data
                break
            rest = stream.read(1 << 20)
            if not rest:
                raise ValueError("the archive is cut short")
        yield parsed(b"".join(pieces))


def read_archives(manifest: DataFrame, verify: bool = True) -> DataFrame:
    """One row a record, with the digest and length of its full payload; a response's are computed from the stored bytes."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            for path in part["path"]:
                rows = []
                with opened(path, "r") as stream:
                    for fields, body in records_of(stream):
                        kind, digest, length = fields["WARC-Type"], fields["WARC-Payload-Digest"].removeprefix("sha1:"), int(fields["X-Payload-Length"])
                        if kind == "response" and verify and (len(body), base64.b32encode(hashlib.sha1(body).digest()).decode()) != (length, digest):
                            raise ValueError("a stored payload does not match its digest")
                        uid = fields["WARC-Record-ID"][len("<urn:page:") : -1]
                        refers = fields.get("WARC-Refers-To", "")[len("<urn:page:") : -1]
                        rows.append((int(uid) if uid else None, length, digest, kind, int(refers) if refers else None))
                        if len(rows) == 5000:
                            yield frame(rows)
                            rows = []
                yield frame(rows)

    def frame(rows):
        kinds = {"page_id": "Int64", "payload_bytes": "int64", "payload_digest": object, "record_type": object, "refers_to": "Int64"}
        # Column by column: a frame of rows would make ids beside nulls floats.
        return pd.DataFrame({c: pd.Series([r[i] for r in rows], dtype=kind) for i, (c, kind) in enumerate(kinds.items())})

    n = max(1, manifest.count())
    return manifest.select("path").repartition(n, "path").mapInPandas(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")
