"""WARC archives in seekable Zstandard bundles.

A bundle is a run of WARC records in independent Zstandard frames, a few records each, and at its end
a seek table (a skippable frame, in the layout of the public seekable format: sizes of every frame,
then their number and a magic number). An index row for each record holds its bundle, its frame and
its offset within the decompressed frame, so a single record is read by decompressing one frame.

Records follow WARC/1.1: a bundle begins with a warcinfo record, a response holds the HTTP message (status
line, headers, payload), and WARC-Date is the moment at which `write` was called, the same in all records. The tables
have no HTTP headers of their own, so each message gets the same three lines.

Records with equal payloads of at least `least` bytes: the one with the largest id is a `response`, the
others are `revisit` records without payload that refer to it. Bundles are the rows of a Parquet table in
a folder that all executors share, so they reach any store that Spark writes to, and a task that is
lost writes its own file again; `export` writes them as .warc.zst files where the store is a mounted folder.

Defined cases: a null payload is empty; a null URL is written as an empty header; rows that repeat an
id are all written, and with equal payloads those of the largest id are all responses; a null id is
smaller than all others and is read back as null; line ends in a URL are written as spaces. Extra
columns are ignored; empty tables give empty results.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from datetime import UTC, datetime

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: Fixed values of the public seekable format: magic of a skippable frame, magic at the end of the table.
SKIPPABLE, SEEKABLE = 0x184D2A5E, 0x8F92EAB1
#: Bytes of records in a frame and in a bundle, before compression.
FRAME_BYTES, BUNDLE_BYTES = 256 << 10, 8 << 20


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def now() -> str:
    return datetime.now(UTC).strftime("%Y-%m-%dT%H:%M:%SZ")


def warcinfo(name: str, date: str) -> bytes:
    """The record that describes a bundle."""
    block = b"software: cadence\r\nformat: WARC File Format 1.1\r\n"
    head = ["WARC/1.1", "WARC-Type: warcinfo", f"WARC-Record-ID: <urn:uuid:{uuid.UUID(name)}>", f"WARC-Date: {date}", f"WARC-Filename: {name}.warc.zst", "Content-Type: application/warc-fields", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def record(page_id: int | None, url: str | None, payload: bytes, payload_digest: str, refers_to: int | None, date: str = "1970-01-01T00:00:00Z") -> bytes:
    """One WARC/1.1 record; a revisit carries the HTTP headers and the digest and size of the payload, not the payload."""
    kind = "response" if refers_to is None else "revisit"
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>", f"WARC-Date: {date}", f"WARC-Target-URI: {' '.join((url or '').splitlines())}", f"WARC-Payload-Digest: sha1:{payload_digest}", f"X-Payload-Length: {len(payload)}"]
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
        payload = b""
    head += ["Content-Type: application/http;msgtype=response", f"Content-Length: {len(http) + len(payload)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + http + payload + b"\r\n\r\n"


def parse(data: bytes, at: int = 0) -> tuple[dict[str, str], bytes, int]:
    """(headers, payload, offset after the record) of the record at an offset; the payload is what follows the HTTP headers."""
    end = data.index(b"\r\n\r\n", at)
    lines = data[at:end].decode().split("\r\n")
    headers = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines[1:])
    size = int(headers["Content-Length"])
    begin, after = end + 4, end + 4 + size
    if headers["Content-Type"].startswith("application/http"):
        begin = data.index(b"\r\n\r\n", begin, after) + 4
    return headers, data[begin:after], after + 4


class Bundle:
    """Collects records; finish() gives the bytes and (id, frame, offset) of every record."""

    def __init__(self, frame_bytes: int = FRAME_BYTES):
        import zstandard

        self.zip, self.frame_bytes = zstandard.ZstdCompressor(level=3), frame_bytes
        self.frames, self.sizes, self.open, self.where, self.total, self.name = [], [], bytearray(), [], 0, None

    def add(self, page_id, data: bytes) -> None:
        if self.open and len(self.open) + len(data) > self.frame_bytes:
            self.close()
        self.where.append((page_id, len(self.frames), len(self.open)))
        self.about(data)

    def about(self, data: bytes) -> None:
        """A record that no index row points to."""
        self.open += data
        self.total += len(data)

    def close(self) -> None:
        if self.open:
            self.frames.append(self.zip.compress(bytes(self.open)))
            self.sizes.append((len(self.frames[-1]), len(self.open)))
            self.open = bytearray()

    def finish(self) -> bytes:
        self.close()
        table = b"".join(struct.pack("<II", *s) for s in self.sizes) + struct.pack("<IBI", len(self.sizes), 0, SEEKABLE)
        return b"".join(self.frames) + struct.pack("<II", SKIPPABLE, len(table)) + table


def seek_table(data: bytes) -> list[tuple[int, int, int]]:
    """(offset, compressed size, size) of every frame, from the end of a bundle."""
    n, _, magic = struct.unpack("<IBI", data[-9:])
    if magic != SEEKABLE:
        raise ValueError("no seek table at the end")
    at, out = 0, []
    for small, large in struct.iter_unpack("<II", data[-9 - 8 * n : -9]):
        out.append((at, small, large))
        at += small
    return out


def read_record(data: bytes, frame: int, offset: int) -> tuple[dict[str, str], bytes]:
    """One record by its place: one frame is decompressed."""
    import zstandard

    at, small, large = seek_table(data)[frame]
    whole = zstandard.ZstdDecompressor().decompress(data[at : at + small], max_output_size=large)
    return parse(whole, offset)[:2]


def elected(pages: DataFrame, id_col: str, html_col: str, least: int) -> DataFrame:
    """(id, url, html, refers_to): digests alone are grouped, and payloads move only where ids meet."""

    def digests(batches):
        for batch in (x for b in batches for x in common.slices(b, "html", 4 << 20)):
            data = [(x or "").encode() for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([digest(d) for d in data]), pa.array([len(d) for d in data], pa.int64())], names=["id", "digest", "size"])

    seen = common.stored(pages.select(F.col(id_col).cast("long").alias("id"), F.col(html_col).alias("html")).mapInArrow(digests, "id long, digest string, size long"), "warc-digests")
    many = seen.where(F.col("size") >= least).groupBy("digest").agg(F.max("id").alias("refers_to"), F.min("id").alias("first"), F.count("id").alias("n"), F.count("*").alias("all")).where((F.col("first") < F.col("refers_to")) | (F.col("n") < F.col("all"))).select("digest", "refers_to")
    # a row for each page that revisits; the join's own skew handling splits a payload that very many pages have
    return seen.join(many, "digest").where("NOT (id <=> refers_to) AND refers_to IS NOT NULL").select("id", "digest", "refers_to").distinct()


def write(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least: int = 0) -> None:
    """Writes bundles under path/bundles and the index of records under path/index."""
    spark, date = pages.sparkSession, now()
    revisits = elected(pages, id_col, html_col, least)
    plain = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"))
    revisits = revisits.withColumnRenamed("id", "r").withColumnRenamed("digest", "d")
    joined = plain.join(revisits, plain["id"].eqNullSafe(revisits["r"]), "left").select("id", "url", "html", "d", "refers_to")

    def pack(batches):
        def begin():
            fresh = Bundle()
            fresh.name = uuid.uuid4().hex
            fresh.about(warcinfo(fresh.name, date))
            return fresh

        bundle = begin()

        def out():
            ids, frames, offsets = zip(*bundle.where, strict=True)
            index = pa.array([[{"id": i, "frame": f, "offset": o} for i, f, o in zip(ids, frames, offsets, strict=True)]], pa.list_(pa.struct([("id", pa.int64()), ("frame", pa.int32()), ("offset", pa.int32())])))
            return pa.RecordBatch.from_arrays([pa.array([bundle.name]), pa.array([bundle.finish()], pa.binary()), index], names=["bundle", "data", "records"])

        for batch in (x for b in batches for x in common.slices(b, "html", 4 << 20)):
            for page_id, url, html, d, refers in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                payload = (html or "").encode()
                own = digest(payload)
                # rows that repeat an id may differ in their payload: only the elected digest is a revisit
                bundle.add(page_id, record(page_id, url, payload, own, refers if d == own else None, date))
                if bundle.total >= BUNDLE_BYTES:
                    yield out()
                    bundle = begin()
        if bundle.where:
            yield out()

    joined.mapInArrow(pack, "bundle string, data binary, records array<struct<id:long,frame:int,offset:int>>").write.option("compression", "uncompressed").parquet(f"{path}/bundles")


def index(spark, path: str) -> DataFrame:
    """(id, bundle, frame, offset) of every record: the data column is not read."""
    return spark.read.parquet(f"{path}/bundles").select("bundle", F.explode("records").alias("r")).select("r.*", "bundle")


def read(spark, path: str) -> DataFrame:
    """Every record of the archives: (page_id, url, payload_bytes, payload_digest, record_type, refers_to, payload)."""
    import re

    urn = re.compile(r"<urn:page:(-?\d*)>")

    def run(batches):
        import zstandard

        unzip = zstandard.ZstdDecompressor()
        for batch in batches:
            for data in batch.column(0).to_pylist():
                for at, small, large in seek_table(data):
                    whole, next_ = unzip.decompress(data[at : at + small], max_output_size=large), 0
                    rows = []
                    while next_ < len(whole):
                        headers, block, next_ = parse(whole, next_)
                        if headers["WARC-Type"] == "warcinfo":
                            continue
                        name = urn.match(headers["WARC-Record-ID"])[1]
                        refers = urn.match(headers["WARC-Refers-To"])[1] if "WARC-Refers-To" in headers else None
                        kind = headers["WARC-Type"]
                        size = int(headers["X-Payload-Length"])
                        own = digest(block) if kind == "response" else headers["WARC-Payload-Digest"].removeprefix("sha1:")
                        if kind == "response" and (own != headers["WARC-Payload-Digest"].removeprefix("sha1:") or size != len(block)):
                            raise ValueError(f"record {name} is damaged")
                        rows.append((int(name) if name else None, headers["WARC-Target-URI"], size, own, kind, int(refers) if refers else None, block))
                    kinds = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary())
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"])

    return spark.read.parquet(f"{path}/bundles").select("data").mapInArrow(run, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary")


def lookup(spark, path: str, ids: list[int]) -> list[tuple[dict[str, str], bytes]]:
    """Single records, by the index and one frame each."""
    places = {r["id"]: r for r in index(spark, path).where(F.col("id").isin(ids)).collect()}
    data = {r["bundle"]: bytes(r["data"]) for r in spark.read.parquet(f"{path}/bundles").where(F.col("bundle").isin([p["bundle"] for p in places.values()])).select("bundle", "data").collect()}
    return [read_record(data[places[i]["bundle"]], places[i]["frame"], places[i]["offset"]) for i in ids if i in places]


def export(spark, path: str, folder: str) -> None:
    """The bundles as files, for a folder that all executors have mounted."""

    def save(rows):
        import os

        for r in rows:
            temp = f"{folder}/.{r['bundle']}.part"
            with open(temp, "wb") as f:
                f.write(r["data"])
            os.replace(temp, f"{folder}/{r['bundle']}.warc.zst")

    spark.read.parquet(f"{path}/bundles").select("bundle", "data").foreachPartition(save)


def roundtrip(pages: DataFrame, least: int = 0) -> DataFrame:
    """Writes the archives to the shared folder and reads them back; the full payload's size and digest."""
    spark = pages.sparkSession
    path = f"{common.shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    write(pages, path, least=least)
    return read(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
