"""WARC archives with a Zstandard dictionary of their own.

Pages with equal payloads become one response record (smallest page_id) and
revisit records that refer to it.  The choice is made in groups of (digest,
salt), so that a payload that many pages share is dealt to many tasks.  Each
archive trains a dictionary on a bounded sample of its own records, stores it
in a leading skippable frame and compresses every record as a frame of its own.

Null html is the empty payload.  Rows without page_id come after all others;
of repeated rows one is the response.  An empty table gives no archives.
"""

from __future__ import annotations

import base64
import hashlib
import io
import struct
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut

# Fixed values of the formats.
DICT_MAGIC = 0x184D2A5D
VERSION = b"WARC/1.1\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
HTTP_HEAD = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {}\r\n\r\n"
#: Records are written under one date, so that equal pages give equal archives.
DATE = "2024-01-01T00:00:00Z"

#: Payload bytes of one archive, about; bytes and records that train its dictionary at most; its size; compression level.
ARCHIVE_BYTES, SAMPLE_BYTES, SAMPLE_RECORDS, DICT_BYTES, LEVEL = 8 << 20, 1 << 20, 256, 32 << 10, 3
#: Rows of one payload that are dealt by one salt, about, and least number of salts.
SALT_ROWS, LEAST_SALTS = 1 << 16, 32


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(page_id: int | None, url: str | None, nth: int) -> str:
    """A URN whose last 64 bits are the page_id; the first ones tell pages with equal or no id apart."""
    mark = hashlib.sha1(f"{nth}\n{url}".encode()).digest()[:7]
    raw = (bytes([page_id is not None]) + mark + struct.pack(">q", page_id or 0)).hex()
    return f"<urn:uuid:{raw[:8]}-{raw[8:12]}-{raw[12:16]}-{raw[16:20]}-{raw[20:]}>"


def page_of(urn: str) -> int | None:
    raw = bytes.fromhex(urn.strip("<>").rpartition(":")[2].replace("-", ""))
    return struct.unpack(">q", raw[8:])[0] if raw[0] else None


def record(kind: str, urn: str, url: str | None, payload: bytes, size: int, digest: str, refers_to: str | None) -> bytes:
    """One record; a revisit holds the HTTP head only, with the length of the payload it stands for."""
    block = HTTP_HEAD.format(size).encode() + (payload if kind == "response" else b"")
    head = [("WARC-Type", kind), ("WARC-Record-ID", urn), ("WARC-Date", DATE)]
    if url is not None:
        head.append(("WARC-Target-URI", url.replace("\r", "%0D").replace("\n", "%0A")))
    head.append(("WARC-Payload-Digest", f"sha1:{digest}"))
    if kind == "revisit":
        head += [("WARC-Profile", PROFILE), ("WARC-Refers-To", refers_to)]
    head += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return VERSION + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + block + b"\r\n\r\n"


def train(records: list[bytes]) -> bytes:
    """A dictionary from an even sample of the records; raw content where there are too few to train on."""
    step, some, size = max(1, len(records) // SAMPLE_RECORDS), [], 0
    for r in records[::step]:
        some.append(r[: SAMPLE_BYTES // 8])
        size += len(some[-1])
        if size >= SAMPLE_BYTES:
            break
    try:
        return zstandard.train_dictionary(DICT_BYTES, some).as_bytes()
    except zstandard.ZstdError:
        return b"".join(some)[-DICT_BYTES:]


def write_archive(records: list[bytes]) -> bytes:
    raw = train(records)
    squeeze = zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(raw))
    return struct.pack("<II", DICT_MAGIC, len(raw)) + raw + b"".join(map(squeeze.compress, records))


def read_archive(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers (lower-case names) and block of each record."""
    magic, size = struct.unpack("<II", data[:8])
    if magic != DICT_MAGIC:
        raise ValueError("no dictionary frame leads the archive")
    reader = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(data[8 : 8 + size])).stream_reader(data[8 + size :], read_across_frames=True)
    lines = io.BufferedReader(reader, 1 << 20)
    while version := lines.readline():
        if version != VERSION:
            raise ValueError("a record doesn't begin with its version")
        head = {}
        while (line := lines.readline()) != b"\r\n":
            name, _, value = line.decode().partition(":")
            head[name.lower()] = value.strip()
        block = lines.read(int(head["content-length"]))
        if lines.read(4) != b"\r\n\r\n":
            raise ValueError("a record doesn't end as it should")
        yield head, block


def choose(pages: DataFrame, least_bytes: int) -> DataFrame:
    """page_id, url, html, size, nth and, for revisits, the page_id and url of the response."""
    rows = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    salts = max(LEAST_SALTS, -(-pages.count() // SALT_ROWS))
    rows = rows.withColumn("size", F.octet_length("html").cast("long")).withColumn("sha", F.sha1("html")).withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(salts)))
    order = F.struct(F.col("page_id").isNull().alias("none"), "page_id", F.col("url").isNull().alias("bare"), "url", "salt")
    heads = rows.groupBy("sha", "salt").agg(F.min(order).alias("own"))  # at most one row for each payload and salt
    heads = heads.select("sha", "salt", F.min("own").over(Window.partitionBy("sha")).alias("first"))
    nth = F.row_number().over(Window.partitionBy("sha", "salt").orderBy(F.col("page_id").asc_nulls_last(), F.col("url").asc_nulls_last()))
    joined = rows.withColumn("nth", nth).join(heads, ["sha", "salt"])
    is_first = (F.col("size") < least_bytes) | ((F.col("nth") == 1) & (F.col("salt") == F.col("first.salt")))
    return joined.select("page_id", "url", F.when(is_first, F.col("html")).alias("html"), "size", "sha", "nth", is_first.alias("response"), F.col("first.page_id").alias("first_id"), F.col("first.url").alias("first_url"))


def write(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """One row per archive: its bytes."""

    def run(batches):
        records, size = [], 0
        for batch in batches:
            for page, url, html, n, sha, nth, response, first, first_url in zip(*(c.to_pylist() for c in batch.columns)):
                digest = base64.b32encode(bytes.fromhex(sha)).decode()
                urn = record_id(page, url, nth)
                if response:
                    records.append(record("response", urn, url, html.encode(), n, digest, None))
                else:
                    records.append(record("revisit", urn, url, b"", n, digest, record_id(first, first_url, 1)))
                size += len(records[-1])
                if size >= ARCHIVE_BYTES:
                    yield pa.RecordBatch.from_arrays([pa.array([write_archive(records)], pa.binary())], names=["archive"])
                    records, size = [], 0
        if records:
            yield pa.RecordBatch.from_arrays([pa.array([write_archive(records)], pa.binary())], names=["archive"])

    return choose(pages, least_bytes).mapInArrow(run, "archive binary")


def read(archives: DataFrame) -> DataFrame:
    """One row per record: page_id, url, record_type, payload (null for revisits), payload_bytes, payload_digest, refers_to.

    Length and digest of a response are those of the payload itself; a revisit states them in its heads.
    """

    def run(batches):
        for batch in batches:
            for data in batch.column(0).to_pylist():
                rows = []
                for head, block in read_archive(data):
                    http, _, payload = block.partition(b"\r\n\r\n")
                    stated = head["warc-payload-digest"].removeprefix("sha1:")
                    own = page_of(head["warc-record-id"])
                    if head["warc-type"] == "response":
                        rows.append((own, head.get("warc-target-uri"), "response", payload, len(payload), base32_sha1(payload), None))
                    else:
                        length = next(int(x.split(b":")[1]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:"))
                        rows.append((own, head.get("warc-target-uri"), "revisit", None, length, stated, page_of(head["warc-refers-to"])))
                kinds = [pa.int64(), pa.string(), pa.string(), pa.binary(), pa.int64(), pa.string(), pa.int64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=["page_id", "url", "record_type", "payload", "payload_bytes", "payload_digest", "refers_to"])

    return archives.mapInArrow(run, "page_id long, url string, record_type string, payload binary, payload_bytes long, payload_digest string, refers_to long")


def round_trip(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """Write all pages, read the archives back."""
    return read(cut(write(pages, least_bytes))).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
