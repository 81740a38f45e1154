"""Web archives packed in ZIP files, and a reader that never extracts them.

Writer: each task packs its pages into archives; an archive is a ZIP with two stored members, the gzipped
WARC records and an index of their ranges. Reader: the end record, the ZIP64 end record where there is one,
the central directory and the local headers give each stored member's place in the file; the index gives the
records' ranges, and every record is one range read. Only attempts that Spark commits are listed in the
manifest, so archives of lost executors are left aside.

Cases: a null html is an empty payload; equal payloads are stored once, whatever their number; a null
page_id is never preferred as the stored one; rows repeated with the smallest page_id are all responses;
an empty table writes no archive; a compressed or damaged member raises ValueError.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import struct
import uuid
import zipfile
import zlib
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, scratch, text_or_empty

ARCHIVE_BYTES = 64 << 20
RECORDS, INDEX = "archive/data.warc.gz", "indexes/index.cdx"
DATE = "1970-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(page_id, url: str, payload: bytes, refers_to) -> bytes:
    """One WARC record. A revisit keeps the HTTP head (with the payload's length) and no payload."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{page_id}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {' '.join((url or '').split())}", f"WARC-Payload-Digest: sha1:{digest(payload)}"]
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(head).encode() + block + b"\r\n\r\n"


@dataclass
class Parsed:
    headers: dict[str, str]
    payload: bytes
    payload_bytes: int

    @property
    def page_id(self) -> str:
        return self.headers["warc-record-id"][len("<urn:page:") : -1]


def parse_record(raw: bytes) -> Parsed:
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    block = rest[: int(headers["content-length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    length = next(int(x.split(b":")[1]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:"))
    if headers["warc-type"] == "response" and (len(payload) != length or f"sha1:{digest(payload)}" != headers["warc-payload-digest"]):
        raise ValueError("payload does not match its digest")
    return Parsed(headers, payload, length)


@dataclass
class Member:
    name: str
    method: int
    size: int
    crc: int
    header_at: int


def _wide(extra: bytes, fields: list[int]) -> list[int]:
    """Replace fields that are all ones by the values of the ZIP64 extra field, in its order."""
    at = 0
    while at + 4 <= len(extra):
        kind, n = struct.unpack_from("<HH", extra, at)
        if kind == 1:
            values = iter(struct.unpack_from(f"<{n // 8}Q", extra, at + 4))
            return [next(values) if x == 0xFFFFFFFF else x for x in fields]
        at += 4 + n
    return fields


def directory(read, size: int) -> list[Member]:
    """Members of a ZIP of ``size`` bytes; ``read(at, n)`` gives a range of it."""
    tail_at = max(0, size - 65_557)
    tail = read(tail_at, size - tail_at)
    end = tail.rfind(b"PK\5\6")
    if end < 0:
        raise ValueError("no end of central directory")
    count, length, at = struct.unpack_from("<HLL", tail, end + 10)
    if end >= 20 and tail[end - 20 : end - 16] == b"PK\6\7":
        wide_at = struct.unpack_from("<Q", tail, end - 12)[0]
        wide = read(wide_at, 56)
        if wide[:4] != b"PK\6\6":
            raise ValueError("broken ZIP64 locator")
        count, length, at = struct.unpack_from("<QQQ", wide, 32)
    listing, p, out = read(at, length), 0, []
    for _ in range(count):
        if listing[p : p + 4] != b"PK\1\2":
            raise ValueError("broken central directory")
        method, = struct.unpack_from("<H", listing, p + 10)
        crc, packed, whole, n, m, k = struct.unpack_from("<LLLHHH", listing, p + 16)
        header, = struct.unpack_from("<L", listing, p + 42)
        extra = listing[p + 46 + n : p + 46 + n + m]
        whole, packed, header = _wide(extra, [whole, packed, header])
        out.append(Member(listing[p + 46 : p + 46 + n].decode(), method, packed, crc, header))
        p += 46 + n + m + k
    return out


def content_at(read, member: Member) -> int:
    if member.method != 0:
        raise ValueError(f"{member.name} is not stored")
    head = read(member.header_at, 30)
    if head[:4] != b"PK\3\4":
        raise ValueError("broken local header")
    n, m = struct.unpack_from("<HH", head, 26)
    return member.header_at + 30 + n + m


def records(read, size: int):
    """(index line's page_id, record) of an archive, by one range read a record."""
    members = {m.name: m for m in directory(read, size)}
    index, data = members[INDEX], members[RECORDS]
    listing = read(content_at(read, index), index.size)
    if zlib.crc32(listing) != index.crc:
        raise ValueError("damaged index")
    base = content_at(read, data)
    for line in listing.decode().splitlines():
        key, at, n = line.rsplit(" ", 2)
        yield key, parse_record(gzip.decompress(read(base + int(at), int(n))))


def file_system(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path)


def with_first(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """page_id, url, html and refers_to: the smallest page_id with an equal payload, if it is another."""
    body = text_or_empty("html")
    rows = pages.select("page_id", "url", body.alias("html"), F.sha1(body).alias("__sha"))
    several = rows.where(F.octet_length("html") >= least_bytes).groupBy("__sha").agg(F.min("page_id").alias("__first"), F.count("*").alias("__n")).where("__n > 1").drop("__n")
    other = F.when(~F.col("page_id").eqNullSafe(F.col("__first")), F.col("__first"))
    # a table of its own, so that the join is free to split a payload with very many copies
    return rows.join(cut(several, "warc-several"), "__sha", "left").select("page_id", "url", "html", other.alias("refers_to"))


def write(rows: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Archives of ``rows`` under ``folder``; the manifest (path, records)."""

    def run(batches):
        files, base = file_system(folder)
        files.create_dir(base, recursive=True)

        def close(parts, index):
            name = f"{base}/{uuid.uuid4().hex}.zip"
            with files.open_output_stream(name) as sink, zipfile.ZipFile(sink, "w", zipfile.ZIP_STORED) as z:
                with z.open(zipfile.ZipInfo(RECORDS), "w", force_zip64=True) as f:
                    for x in parts:
                        f.write(x)
                z.writestr(zipfile.ZipInfo(INDEX), "".join(index))
            return pa.RecordBatch.from_arrays([pa.array([name.rsplit("/", 1)[1]]), pa.array([len(index)], pa.int64())], ["name", "records"])

        parts, index, at = [], [], 0
        for batch in batches:
            for k in range(batch.num_rows):
                page_id, url, html, other = (batch.column(c)[k].as_py() for c in range(4))
                raw = gzip.compress(record(page_id, url, (html or "").encode(), other), 1, mtime=0)
                index.append(f"{page_id} {at} {len(raw)}\n")
                parts.append(raw)
                at += len(raw)
                if at >= archive_bytes:
                    yield close(parts, index)
                    parts, index, at = [], [], 0
        if index:
            yield close(parts, index)

    return cut(rows.mapInArrow(run, "name string, records bigint"), "warc-manifest")


def read(manifest: DataFrame, folder: str, id_type: str = "bigint") -> DataFrame:
    """One row a record of the archives that ``manifest`` lists."""
    names = ("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")

    def run(batches):
        files, base = file_system(folder)
        for batch in batches:
            for name in batch.column(0).to_pylist():
                rows = []
                with files.open_input_file(f"{base}/{name}") as f:

                    def part(at, n, f=f):
                        f.seek(at)
                        return f.read(n)

                    for key, r in records(part, f.size()):
                        if key != r.page_id:
                            raise ValueError("index and record differ")
                        other = r.headers.get("warc-refers-to")
                        rows.append((key if key != "None" else None, r.payload_bytes, r.headers["warc-payload-digest"].removeprefix("sha1:"), r.headers["warc-type"], other and other[len("<urn:page:") : -1]))
                for a in range(0, len(rows), 10_000):
                    yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in rows[a : a + 10_000]], pa.int64() if i == 1 else pa.string()) for i in range(5)], names)

    out = manifest.select("name").mapInArrow(run, "page_id string, payload_bytes bigint, payload_digest string, record_type string, refers_to string")
    return out.withColumn("page_id", F.col("page_id").cast(id_type)).withColumn("refers_to", F.col("refers_to").cast(id_type))


def op9_warc(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    folder = scratch(spark, "warc")
    manifest = write(with_first(pages), folder)
    return read(manifest.repartition(max(1, manifest.count())), folder, pages.schema["page_id"].dataType.simpleString())
