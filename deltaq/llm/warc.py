"""WARC archives as a Python data source, for writing and reading.

``df.write.format("warc")`` takes rows (record_id, type, uri, refers_to, headers, payload)
and writes record-compressed archives: every record is one gzip member whose extra field
``sl`` carries the member's compressed length and the payload's length.  Each task writes
to a hidden file that the driver renames on commit, so lost or repeated tasks leave
nothing behind.

``spark.read.format("warc")`` plans partitions from files, packed to ``split_bytes``.
Predicates on ``type``, ``record_id``, ``uri`` and ``refers_to`` are pushed down: a record
is inflated up to its blank line, its headers are tested, and a record that fails is
skipped by its ``sl`` length without inflating the payload.  With option
``payload=false`` payloads are never inflated and come back as null.  Plain (not
compressed) archives and gzip members without ``sl`` are read too.

Paths may be local (``file:`` or bare) or any URI that pyarrow's file systems open.

Defined results: a null payload is an empty one; an empty folder gives no rows; records
keep every header in ``headers``.
"""

from __future__ import annotations

import base64
import hashlib
import io
import os
import struct
import uuid
import zlib
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import (
    DataSource,
    DataSourceReader,
    DataSourceWriter,
    EqualTo,
    Filter,
    In,
    InputPartition,
    WriterCommitMessage,
)

from .common import scratch, stored

SCHEMA = "record_id string, type string, uri string, refers_to string, headers map<string,string>, payload_bytes bigint, payload_digest string, payload binary"
#: Header names of the columns, as the WARC format has them; fixed values.
NAMES = {"record_id": "WARC-Record-ID", "type": "WARC-Type", "uri": "WARC-Target-URI", "refers_to": "WARC-Refers-To"}
DATE = "2024-01-01T00:00:00Z"
SPLIT_BYTES = 64 << 20
READ = 1 << 16


def _system(path: str):
    """A pyarrow file system and the path in it."""
    from pyarrow import fs

    if "://" in path or path.startswith("file:"):
        if path.startswith("file:"):
            return fs.LocalFileSystem(), "/" + path[5:].lstrip("/")
        return fs.FileSystem.from_uri(path)
    return fs.LocalFileSystem(), os.path.abspath(path)


def bare_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_bytes(headers: dict[str, str], payload: bytes) -> bytes:
    lines = "".join(f"{k}: {v}\r\n" for k, v in headers.items())
    return b"WARC/1.1\r\n" + lines.encode() + b"\r\n" + payload + b"\r\n\r\n"


def member(record: bytes, payload_bytes: int, level: int = 1) -> bytes:
    """One gzip member with its own length in the extra field ``sl``."""
    pack = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = pack.compress(record) + pack.flush()
    length = 10 + 2 + 12 + len(body) + 8
    extra = b"sl" + struct.pack("<HII", 8, length & 0xFFFFFFFF, payload_bytes & 0xFFFFFFFF)
    return b"\x1f\x8b\x08\x04\0\0\0\0\0\xff" + struct.pack("<H", len(extra)) + extra + body + struct.pack("<II", zlib.crc32(record), len(record) & 0xFFFFFFFF)


class _Bytes:
    """A stream with the few reads that the parser needs."""

    def __init__(self, raw):
        self.raw, self.kept = raw, b""

    def read(self, n: int) -> bytes:
        while len(self.kept) < n:
            more = self.raw.read(max(READ, n - len(self.kept)))
            if not more:
                break
            self.kept += more
        out, self.kept = self.kept[:n], self.kept[n:]
        return out

    def some(self) -> bytes:
        if self.kept:
            out, self.kept = self.kept, b""
            return out
        return self.raw.read(READ)

    def back(self, data: bytes) -> None:
        self.kept = data + self.kept

    def skip(self, n: int) -> None:
        if n <= len(self.kept):
            self.kept = self.kept[n:]
        else:
            n -= len(self.kept)
            self.kept = b""
            self.raw.seek(n, 1)


class _Inflated:
    """The content of one gzip member, inflated no further than asked for."""

    def __init__(self, stream: _Bytes):
        self.stream, self.z, self.kept = stream, zlib.decompressobj(31), b""

    def read(self, n: int) -> bytes:
        while len(self.kept) < n and not self.z.eof:
            data = self.z.unconsumed_tail or self.stream.some()
            if not data:
                raise EOFError("archive ends inside a record")
            self.kept += self.z.decompress(data, max(READ, n - len(self.kept)))
        out, self.kept = self.kept[:n], self.kept[n:]
        return out

    def until(self, mark: bytes) -> bytes:
        seen = self.read(1024)
        while mark not in seen:
            more = self.read(4096)
            if not more:
                break
            seen += more
        at = seen.find(mark)
        at = len(seen) if at < 0 else at + len(mark)
        self.kept = seen[at:] + self.kept
        return seen[:at]

    def finish(self) -> None:
        while not self.z.eof:
            if not self.read(READ) and not self.z.eof:
                raise EOFError("archive ends inside a record")
        self.stream.back(self.z.unused_data)


class _Plain:
    def __init__(self, stream: _Bytes):
        self.stream = stream

    def read(self, n: int) -> bytes:
        return self.stream.read(n)

    def until(self, mark: bytes) -> bytes:
        seen = b""
        while mark not in seen:
            more = self.stream.some()
            if not more:
                break
            seen += more
        at = seen.find(mark)
        at = len(seen) if at < 0 else at + len(mark)
        self.stream.back(seen[at:])
        return seen[:at]


def parse_headers(head: bytes) -> dict[str, str]:
    out: dict[str, str] = {}
    for line in head.decode("utf-8", "replace").split("\r\n")[1:]:
        name, colon, value = line.partition(":")
        if colon:
            out[name.strip()] = value.strip()
    return out


def read_archive(raw, wanted, with_payload: bool = True) -> Iterator[tuple[dict[str, str], bytes | None]]:
    """Headers and payload of the records of one archive whose headers are wanted."""
    stream = _Bytes(raw)
    while True:
        start = stream.read(2)
        if not start:
            return
        if start == b"\r\n":
            continue
        if start != b"\x1f\x8b":  # a plain record
            stream.back(start)
            record = _Plain(stream)
            headers = parse_headers(record.until(b"\r\n\r\n"))
            length = int(headers.get("Content-Length", 0))
            if wanted(headers):
                payload = None
                if with_payload:
                    payload = stream.read(length)
                else:
                    stream.skip(length)
                yield headers, payload
            else:
                stream.skip(length)
            continue
        fixed = stream.read(8)
        length = 0
        head = start + fixed
        if fixed[1] & 4:
            size = stream.read(2)
            extra = stream.read(struct.unpack("<H", size)[0])
            head += size + extra
            if extra[:2] == b"sl" and len(extra) >= 12:
                length = struct.unpack("<I", extra[4:8])[0]
        if length:
            body = stream.read(min(4096, length - len(head)))
            one = _Inflated(_Bytes(io.BytesIO(head + body)))
            try:
                top = one.until(b"\r\n\r\n")
            except EOFError:
                body += stream.read(length - len(head) - len(body))
                one = _Inflated(_Bytes(io.BytesIO(head + body)))
                top = one.until(b"\r\n\r\n")
            headers = parse_headers(top)
            rest = length - len(head) - len(body)
            if not wanted(headers):
                stream.skip(rest)
            elif not with_payload:
                stream.skip(rest)
                yield headers, None
            else:
                one.stream.raw = io.BytesIO(stream.read(rest)) if rest else one.stream.raw
                yield headers, one.read(int(headers.get("Content-Length", 0)))
        else:
            stream.back(head)
            one = _Inflated(stream)
            headers = parse_headers(one.until(b"\r\n\r\n"))
            payload = None
            keep = wanted(headers)
            if keep and with_payload:
                payload = one.read(int(headers.get("Content-Length", 0)))
            one.kept = b""
            one.finish()
            if keep:
                yield headers, payload


class _Files(InputPartition):
    def __init__(self, paths: list[str]):
        self.paths = paths


class WarcReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.path = options["path"]
        self.split = int(options.get("split_bytes", SPLIT_BYTES))
        self.with_payload = str(options.get("payload", "true")).lower() != "false"
        self.tests: list[tuple[str, frozenset[str]]] = []

    def pushFilters(self, filters: list[Filter]):
        for f in filters:
            column = f.attribute[0] if getattr(f, "attribute", None) and len(f.attribute) == 1 else None
            if column in NAMES and isinstance(f, EqualTo) and isinstance(f.value, str):
                self.tests.append((NAMES[column], frozenset([f.value])))
            elif column in NAMES and isinstance(f, In) and all(isinstance(v, str) for v in f.value):
                self.tests.append((NAMES[column], frozenset(f.value)))
            else:
                yield f

    def partitions(self):
        from pyarrow import fs

        system, top = _system(self.path)
        files = [x for x in system.get_file_info(fs.FileSelector(top, recursive=True, allow_not_found=True)) if x.is_file and x.base_name.endswith((".warc", ".warc.gz")) and not x.base_name.startswith((".", "_"))]
        packed: list[list[str]] = []
        room = 0
        for x in sorted(files, key=lambda x: -x.size):
            if not packed or room < x.size:
                packed.append([])
                room = self.split
            packed[-1].append(x.path)
            room -= x.size
        return [_Files(p) for p in packed] or [_Files([])]

    def wanted(self, headers: dict[str, str]) -> bool:
        return all(headers.get(name) in values for name, values in self.tests)

    def read(self, partition: _Files):
        system, _ = _system(self.path)
        for path in partition.paths:
            with system.open_input_file(path) as raw:
                for headers, payload in read_archive(raw, self.wanted, self.with_payload):
                    length = headers.get("X-Payload-Bytes", headers.get("Content-Length", "0"))
                    digest = headers.get("WARC-Payload-Digest", "").removeprefix("sha1:") or None
                    yield (headers.get(NAMES["record_id"]), headers.get(NAMES["type"]), headers.get(NAMES["uri"]), headers.get(NAMES["refers_to"]), headers, int(length), digest, payload)


class _Written(WriterCommitMessage):
    def __init__(self, moves: list[tuple[str, str]]):
        self.moves = moves


class WarcWriter(DataSourceWriter):
    """Rows (record_id, type, uri, refers_to, headers, payload) to one or more archives a task."""

    def __init__(self, options: dict[str, str]):
        self.path = options["path"]
        self.split = int(options.get("split_bytes", SPLIT_BYTES))
        self.level = int(options.get("level", 1))

    def write(self, rows) -> WriterCommitMessage:
        system, top = _system(self.path)
        system.create_dir(top, recursive=True)
        moves: list[tuple[str, str]] = []
        out = None
        try:
            for row in rows:
                if out is None or out.tell() >= self.split:
                    if out is not None:
                        out.close()
                    name = f"part-{uuid.uuid4().hex}.warc.gz"
                    moves.append((f"{top}/.{name}.open", f"{top}/{name}"))
                    out = system.open_output_stream(moves[-1][0])
                payload = bytes(row["payload"] or b"")
                headers = {NAMES["type"]: row["type"], NAMES["record_id"]: row["record_id"], "WARC-Date": DATE}
                if row["uri"] is not None:
                    headers[NAMES["uri"]] = " ".join(row["uri"].split("\r\n")).replace("\n", " ")
                if row["refers_to"] is not None:
                    headers[NAMES["refers_to"]] = row["refers_to"]
                headers |= dict(row["headers"] or {})
                headers.setdefault("WARC-Payload-Digest", f"sha1:{bare_digest(payload)}")
                if row["type"] == "revisit":
                    headers["WARC-Profile"] = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
                    headers["X-Payload-Bytes"] = str(len(payload))
                    payload = b""
                headers["Content-Length"] = str(len(payload))
                out.write(member(record_bytes(headers, payload), len(payload), self.level))
        finally:
            if out is not None:
                out.close()
        return _Written(moves)

    def commit(self, messages) -> None:
        system, _ = _system(self.path)
        for m in messages:
            for a, b in m.moves if m else ():
                system.move(a, b)

    def abort(self, messages) -> None:
        system, _ = _system(self.path)
        for m in messages:
            for a, _b in m.moves if m else ():
                system.delete_file(a)


class WarcSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "warc"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> WarcReader:
        return WarcReader(self.options)

    def writer(self, schema, overwrite: bool) -> WarcWriter:
        return WarcWriter(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(WarcSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")


def page_urn(page_id):
    return F.concat(F.lit("<urn:page:"), page_id.cast("string"), F.lit(">"))


def to_records(pages: DataFrame) -> DataFrame:
    """A record per page.  Of pages with equal payloads the one with the largest id is the
    response and the others revisit it; several rows with that id are all responses."""
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    rows = pages.select("page_id", "url", payload.alias("payload"), F.sha1(payload).alias("digest"))
    groups = rows.select("digest", "page_id").groupBy("digest").agg(F.max("page_id").alias("last"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    rows = rows.join(groups, "digest", "left")
    again = F.col("page_id") < F.col("last")
    headers = F.map_from_arrays(F.array(F.lit("X-Page-Id")), F.array(F.coalesce(F.col("page_id").cast("string"), F.lit(""))))
    return rows.select(
        F.coalesce(page_urn(F.col("page_id")), F.lit("<urn:page:null>")).alias("record_id"),
        F.when(again, "revisit").otherwise("response").alias("type"),
        F.col("url").alias("uri"),
        F.when(again, page_urn(F.col("last"))).alias("refers_to"),
        headers.alias("headers"),
        "payload",
    )


def archive(pages: DataFrame, path: str) -> None:
    """Writes the pages' records to archives below the path."""
    register(pages.sparkSession)
    to_records(pages).write.format("warc").mode("append").option("path", path).save()


def read(spark: SparkSession, path: str, payload: bool = True, **options) -> DataFrame:
    register(spark)
    return spark.read.format("warc").options(path=path, payload=str(payload).lower(), **options).load()


def round_trip(pages: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to as the archives have
    them; of responses, length and digest are those of the payload that was read."""
    spark = pages.sparkSession
    path = scratch(spark, "warc")
    archive(pages, path)
    urn = lambda c: F.nullif(F.regexp_extract(c, r"^<urn:page:(-?\d+)>$", 1), F.lit("")).cast("long")
    records = read(spark, path)
    base32 = base32_of_sha1(F.col("payload"))
    whole = records.where(F.col("type") == "response").select("record_id", F.octet_length("payload").cast("long").alias("payload_bytes"), base32.alias("payload_digest"), "type", "refers_to")
    light = read(spark, path, payload=False).where(F.col("type") == "revisit").select("record_id", "payload_bytes", "payload_digest", "type", "refers_to")
    both = whole.unionByName(light)
    return both.select(urn("record_id").alias("page_id"), "payload_bytes", "payload_digest", F.col("type").alias("record_type"), urn("refers_to").alias("refers_to"))


def base32_of_sha1(data):
    """Bare upper-case base32 of the SHA-1, by five-bit groups of its hex digits."""
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"

    def bound(value, use):  # the value is computed once, however often it is used
        return F.element_at(F.transform(F.array(value), use), 1)

    def bits(digits):
        return F.concat(*[F.lpad(F.conv(F.substring(digits, 1 + 5 * i, 5), 16, 2), 20, "0") for i in range(8)])

    def letters(b):
        return F.concat(*[F.substring(F.lit(alphabet), F.conv(F.substring(b, i * 5 + 1, 5), 2, 10).cast("int") + 1, F.lit(1)) for i in range(32)])

    return bound(bound(F.sha1(data), bits), letters)


__all__ = ["WarcSource", "archive", "read", "register", "round_trip", "stored", "to_records"]
