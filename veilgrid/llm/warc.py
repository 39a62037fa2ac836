"""WARC archives with a shared Zstandard dictionary: trained on archived records, embedded in a leading skippable frame, one frame for each record.

Equal payloads are archived once: the record with the least page_id is a response, the others revisit it."""

from __future__ import annotations

import hashlib
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import map_arrow
from . import common, store

#: The skippable frame that carries a dictionary, payloads from which revisits are written, the record format's version line.
DICTIONARY_FRAME = 0x184D2A5D
LEAST_REVISIT = 100
VERSION = b"WARC/1.1\r\n"
#: The sample that the dictionary is built from: records (about), and characters of each; and the dictionary's size.
SAMPLE_RECORDS, SAMPLE_BYTES, DICTIONARY_BYTES = 400, 8192, 65536
#: Bytes after which a task begins another archive.
ARCHIVE_BYTES = 64 << 20
LEVEL = 3
SPACE = uuid.UUID("7c0b9d5c-5f0e-5c9a-9d3e-0f6f2b1f6a11")


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(SPACE, f'{page_id}/{digest}')}>"


def _headers(fields: list[tuple[str, str | None]]) -> bytes:
    return VERSION + "".join(f"{k}: {v}\r\n" for k, v in fields if v is not None).encode() + b"\r\n"


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, date: str) -> bytes:
    """One record. A revisit has the response's HTTP head and no payload."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    revisit = refers_to is not None
    block = http if revisit else http + payload
    target = None if url is None else "".join(c if c.isprintable() and c not in " <>" else "".join(f"%{b:02X}" for b in c.encode("utf-8", "replace")) for c in url)
    return _headers([
        ("WARC-Type", "revisit" if revisit else "response"),
        ("WARC-Record-ID", record_id(page_id, digest)),
        ("WARC-Date", date),
        ("WARC-Target-URI", target),
        ("WARC-Payload-Digest", f"sha256:{digest}"),
        ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest" if revisit else None),
        ("WARC-Refers-To", record_id(refers_to, digest) if revisit else None),
        ("WARC-Refers-To-Page", str(refers_to) if revisit else None),
        ("WARC-Page", None if page_id is None else str(page_id)),
        ("Content-Type", "application/http; msgtype=response"),
        ("Content-Length", str(len(block))),
    ]) + block + b"\r\n\r\n"


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and block of one record."""
    head, _, rest = data.partition(b"\r\n\r\n")
    first, *lines = head.split(b"\r\n")
    if first + b"\r\n" != VERSION:
        raise ValueError("no WARC record")
    headers = dict(line.decode().split(": ", 1) for line in lines)
    block = rest[: int(headers["Content-Length"])]
    if len(block) != int(headers["Content-Length"]) or rest[len(block) :] != b"\r\n\r\n":
        raise ValueError("a record's length is wrong")
    return headers, block


def build_dictionary(samples: list[bytes], size: int = DICTIONARY_BYTES) -> bytes:
    """A Zstandard dictionary from records; their plain concatenation where there are too few to train on."""
    joined = b"".join(samples)
    if len(samples) < 8:
        return joined[:size] or VERSION
    try:
        return zstandard.train_dictionary(min(size, max(1024, len(joined) // 8)), samples).as_bytes()
    except zstandard.ZstdError:
        return joined[:size]


class Writer:
    """Frames into a binary handle: the dictionary in a skippable frame first, then a frame for each record."""

    def __init__(self, out, dictionary: bytes, level: int = LEVEL):
        self.out, self.bytes = out, 8 + len(dictionary)
        out.write(struct.pack("<II", DICTIONARY_FRAME, len(dictionary)) + dictionary)
        self.press = zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(dictionary), write_content_size=True)

    def write(self, data: bytes) -> tuple[int, int]:
        frame = self.press.compress(data)
        at = self.bytes
        self.out.write(frame)
        self.bytes += len(frame)
        return at, len(frame)


def records(f) -> Iterator[bytes]:
    """The records of an archive, one at a time, with the dictionary that it carries."""
    magic, n = struct.unpack("<II", f.read(8))
    if magic != DICTIONARY_FRAME:
        raise ValueError("the archive does not begin with a dictionary frame")
    loose = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(f.read(n)))
    data = f.read(1 << 20)
    one, out = loose.decompressobj(), []
    while data:
        out.append(one.decompress(data))
        if one.eof:
            yield b"".join(out)
            data = one.unused_data or f.read(1 << 20)
            one, out = loose.decompressobj(), []
        else:
            data = f.read(1 << 20)
    if out and any(out):
        raise ValueError("the archive ends inside a record")


def _prepared(pages: DataFrame) -> DataFrame:
    """page_id, url, html, digest, first: the least page_id with the same payload where revisits apply, else null."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html"), F.lit("")).alias("html"))
    rows = rows.withColumn("digest", F.sha2(F.col("html"), 256))
    # The least id of payloads that occur again, from narrow rows; a hot payload is one row before the shuffle.
    again = rows.where(F.octet_length("html") >= LEAST_REVISIT).groupBy("digest").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1 and first is not null").select("digest", "first")
    return rows.join(again, "digest", "left").select("page_id", "url", "html", "digest", "first")


def write(spark: SparkSession, pages: DataFrame, folder: str, date: str = "1970-01-01T00:00:00Z") -> DataFrame:
    """Write a record for each row of pages (page_id, url, html) into archives in folder; returns the manifest (file, records, bytes, raw).

    A null html is an empty payload, a null url leaves the target out. Rows that repeat the response's page_id and payload are responses as well; a null
    page_id is never a response that others refer to while another id is there."""
    prepared = _prepared(pages)
    # About SAMPLE_RECORDS by hash of their id, so that no more than the sample travels; the limit is for rows that repeat an id.
    share = min(1.0, SAMPLE_RECORDS / max(1, pages.count()))
    picked = pages.where("page_id is not null and length(html) > 0").where(F.pmod(F.xxhash64("page_id"), F.lit(1 << 30)) < share * (1 << 30))
    sample = picked.select("page_id", F.substring("html", 1, SAMPLE_BYTES).alias("html")).limit(2 * SAMPLE_RECORDS).collect()
    sample.sort(key=lambda r: (r.page_id, r.html))
    dictionary = build_dictionary([record(r.page_id, None, r.html.encode(), hashlib.sha256(r.html.encode()).hexdigest(), None, date) for r in sample])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (row for batch in common.chunks(batches, "html") for row in batch.to_pylist())
        row = next(rows, None)
        while row is not None:
            n = raw = 0
            with store.writing(folder, ".warc.zst") as (f, uri):
                w = Writer(f, dictionary)
                w.write(record_info(date))
                while row is not None and w.bytes < ARCHIVE_BYTES:
                    first = row["first"]
                    data = record(row["page_id"], row["url"], row["html"].encode("utf-8", "replace"), row["digest"], None if first is None or first == row["page_id"] else first, date)
                    w.write(data)
                    n, raw, row = n + 1, raw + len(data), next(rows, None)
            yield pa.RecordBatch.from_pylist([{"file": uri, "records": n, "bytes": w.bytes, "raw": raw}])

    return common.stored(spark, map_arrow(prepared, run, "file string, records long, bytes long, raw long"), "archives")[0]


def record_info(date: str) -> bytes:
    block = b"format: WARC File Format 1.1\r\n"
    return _headers([("WARC-Type", "warcinfo"), ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid5(SPACE, 'info')}>"), ("WARC-Date", date), ("Content-Type", "application/warc-fields"), ("Content-Length", str(len(block)))]) + block + b"\r\n\r\n"


def read_back(spark: SparkSession, manifest: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every page record in the archives. A response's digest is computed again."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]

        def out(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)

        rows = []
        for batch in batches:
            for uri in batch.column(0).to_pylist():
                with store.reading(uri) as f:
                    for data in records(f):
                        headers, block = parse(data)
                        kind = headers["WARC-Type"]
                        if kind == "warcinfo":
                            continue
                        http, _, payload = block.partition(b"\r\n\r\n")
                        size = int(http.rpartition(b"Content-Length: ")[2])
                        digest = headers["WARC-Payload-Digest"].removeprefix("sha256:")
                        if kind == "response" and (len(payload) != size or hashlib.sha256(payload).hexdigest() != digest):
                            raise ValueError(f"{uri}: a payload does not have its digest")
                        page, refers = headers.get("WARC-Page"), headers.get("WARC-Refers-To-Page")
                        rows.append((None if page is None else int(page), size, digest, kind, None if refers is None else int(refers)))
                        if len(rows) >= 5000:
                            yield out(rows)
                            rows = []
        if rows:
            yield out(rows)

    return map_arrow(manifest.select("file").repartition(common.parts(spark), "file"), run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")


def op5_warc_dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """write() of the whole of pages, then read_back(); null payloads, urls and ids as in write()."""
    return read_back(spark, write(spark, common.read(spark, sf_dir, "pages"), common.scratch(spark, "warc")))


OP5_SQL = """
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
q AS (SELECT *, CASE WHEN payload_bytes >= 100 THEN min(page_id) OVER (PARTITION BY payload_digest) ELSE page_id END AS first_id FROM p)
SELECT page_id, CAST(payload_bytes AS BIGINT) AS payload_bytes, payload_digest,
  CASE WHEN first_id = page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN first_id = page_id THEN NULL ELSE first_id END AS refers_to
FROM q
"""
