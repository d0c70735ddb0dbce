"""WARC records in ZIP packages: a writer, and a reader that never extracts an archive.

A package is a ZIP file whose members are stored, not compressed: ``archive/data.warc.gz`` (one gzip member per
record), ``indexes/index.cdxj`` (one line per record with its offset and length) and ``datapackage.json``.  The
reader parses the end record, the ZIP64 end record where there is one, and the central directory; it then knows
where a stored member lies in the package and range-reads the index and single records from there.
"""

from __future__ import annotations

import gzip
import hashlib
import io
import json
import struct
import zipfile
import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from urllib.parse import quote

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import keep, map_arrow, table

PACKAGE_BYTES = 6 << 20
#: Equal payloads of at least so many bytes are written once.
REVISIT_BYTES = 1000
DATA, INDEX, ABOUT = "archive/data.warc.gz", "indexes/index.cdxj", "datapackage.json"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2024-01-01T00:00:00Z"


# ---- ZIP directories -------------------------------------------------------------------------------------------

ReadAt = Callable[[int, int], bytes]


@dataclass(frozen=True)
class Member:
    name: str
    method: int
    size: int
    compressed: int
    header_at: int
    data_at: int


def read_directory(read_at: ReadAt, length: int) -> dict[str, Member]:
    """The members of a ZIP file of `length` bytes, by `read_at(offset, count)` alone."""
    tail_at = max(0, length - 65557)
    tail = read_at(tail_at, length - tail_at)
    at = tail.rfind(b"PK\x05\x06")
    while at >= 0 and (at + 22 > len(tail) or at + 22 + struct.unpack_from("<H", tail, at + 20)[0] != len(tail)):
        at = tail.rfind(b"PK\x05\x06", 0, at)
    if at < 0:
        raise ValueError("no end of central directory: not a ZIP file, or cut short")
    entries, size, start = struct.unpack_from("<HII", tail, at + 10)
    end_at = tail_at + at
    if entries == 0xFFFF or size == 0xFFFFFFFF or start == 0xFFFFFFFF:
        locator = read_at(end_at - 20, 20)
        if locator[:4] != b"PK\x06\x07":
            raise ValueError("ZIP64 end record is missing")
        record = read_at(struct.unpack_from("<Q", locator, 8)[0], 56)
        if record[:4] != b"PK\x06\x06":
            raise ValueError("ZIP64 end record is damaged")
        entries, size, start = struct.unpack_from("<QQQ", record, 32)
    directory, pos, found = read_at(start, size), 0, {}
    for _ in range(entries):
        if directory[pos : pos + 4] != b"PK\x01\x02":
            raise ValueError("central directory is damaged")
        flags, method = struct.unpack_from("<HH", directory, pos + 8)
        packed, full, n_name, n_extra, n_comment = struct.unpack_from("<IIHHH", directory, pos + 20)
        header_at = struct.unpack_from("<I", directory, pos + 42)[0]
        raw = directory[pos + 46 : pos + 46 + n_name]
        extra = directory[pos + 46 + n_name : pos + 46 + n_name + n_extra]
        while len(extra) >= 4:
            tag, n = struct.unpack_from("<HH", extra)
            if tag == 1:  # the 64-bit values stand in this order, each only if its field is all ones
                wide = iter(struct.unpack_from(f"<{n // 8}Q", extra, 4))
                full = next(wide) if full == 0xFFFFFFFF else full
                packed = next(wide) if packed == 0xFFFFFFFF else packed
                header_at = next(wide) if header_at == 0xFFFFFFFF else header_at
            extra = extra[4 + n :]
        local = read_at(header_at, 30)
        if local[:4] != b"PK\x03\x04":
            raise ValueError("local header is damaged")
        data_at = header_at + 30 + sum(struct.unpack_from("<HH", local, 26))
        name = raw.decode("utf-8" if flags & 0x800 else "cp437")
        found[name] = Member(name, method, full, packed, header_at, data_at)
        pos += 46 + n_name + n_extra + n_comment
    return found


class Package:
    """Random access to the records of one package."""

    def __init__(self, read_at: ReadAt, length: int):
        self.read_at, self.members = read_at, read_directory(read_at, length)

    @classmethod
    def of_bytes(cls, data: bytes) -> Package:
        return cls(lambda at, n: data[at : at + n], len(data))

    @classmethod
    def of_uri(cls, uri: str) -> Package:
        """Any file that pyarrow's file systems reach; only the ranges asked for are read."""
        from pyarrow import fs

        system, path = fs.FileSystem.from_uri(uri)
        f = system.open_input_file(path)
        return cls(lambda at, n: f.read_at(n, at), f.size())

    def range(self, name: str, at: int, n: int) -> bytes:
        m = self.members[name]
        if m.method != 0:
            raise ValueError(f"{name} is compressed as a whole: ranges of it can't be read")
        if at < 0 or at + n > m.size:
            raise ValueError(f"range past the end of {name}")
        return self.read_at(m.data_at + at, n)

    def index(self) -> Iterator[dict]:
        text = self.range(INDEX, 0, self.members[INDEX].size)
        for line in text.decode("utf-8").splitlines():
            yield json.loads(line.split(" ", 2)[2])

    def record(self, entry: dict) -> tuple[dict[str, str], bytes]:
        return parse_record(zlib.decompress(self.range(entry["filename"], entry["offset"], entry["length"]), 31))


# ---- WARC records ----------------------------------------------------------------------------------------------


def record_id(page_id: int | None) -> str:
    return f"<urn:page:{'' if page_id is None else page_id}>"


def page_of(text: str) -> int | None:
    n = text.removeprefix("<urn:page:").removesuffix(">")
    return int(n) if n else None


def make_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, revisit: bool) -> bytes:
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: {record_id(page_id)}",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {quote(url or '', safe=':/?#[]@!$&()*+,;=%~')}",
        f"WARC-Payload-Digest: sha1:{digest}",
        "Content-Type: application/http;msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if revisit:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {record_id(refers_to)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    """WARC headers (lower-case names, plus `http-content-length`) and the payload that the record holds."""
    cut = raw.index(b"\r\n\r\n")
    lines = raw[:cut].decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    head = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    n = int(head["content-length"])
    block = raw[cut + 4 : cut + 4 + n]
    if len(block) != n or raw[cut + 4 + n :] != b"\r\n\r\n":
        raise ValueError("a WARC record has another length than it says")
    http = block.index(b"\r\n\r\n")
    for line in block[:http].decode().split("\r\n")[1:]:
        k, _, v = line.partition(":")
        head[f"http-{k.lower()}"] = v.strip()
    return head, block[http + 4 :]


def pack(records: list[tuple[dict, bytes]]) -> bytes:
    """A package of (index fields, raw record) pairs."""
    data, lines = io.BytesIO(), []
    for fields, raw in records:
        at = data.tell()
        data.write(gzip.compress(raw, 5, mtime=0))
        entry = fields | {"offset": at, "length": data.tell() - at, "filename": DATA}
        lines.append(f"{fields['page']} {DATE} {json.dumps(entry)}")
    out = io.BytesIO()
    with zipfile.ZipFile(out, "w", zipfile.ZIP_STORED) as z:
        for name, body in ((DATA, data.getvalue()), (INDEX, "\n".join(lines).encode()), (ABOUT, json.dumps({"records": len(lines)}).encode())):
            z.writestr(zipfile.ZipInfo(name, (1980, 1, 1, 0, 0, 0)), body)
    return out.getvalue()


# ---- operators -------------------------------------------------------------------------------------------------


def mark_revisits(pages: DataFrame, least: int = REVISIT_BYTES) -> DataFrame:
    """page_id, url, payload, digest, response_id: the page whose record holds the payload, null if its own does.

    Of equal payloads of at least `least` bytes the largest page_id holds it.  Null html is an empty payload; rows
    that share page_id and payload are all responses.  Only digests that occur twice or more enter the join, and
    they are counted before they are shuffled, so a payload that fills a third of the pages is one row there.
    """
    p = pages.select("page_id", "url", F.coalesce(F.col("html"), F.lit("")).cast("binary").alias("payload"))
    p = p.withColumn("digest", F.sha1("payload"))
    large = pages.select("page_id", F.coalesce(F.col("html"), F.lit("")).cast("binary").alias("payload")).where(F.octet_length("payload") >= least)
    twice = large.groupBy(F.sha1("payload").alias("digest")).agg(F.max("page_id").alias("response_id"), F.count("*").alias("n")).where("n > 1")
    out = p.join(twice.drop("n"), "digest", "left")
    own = F.col("response_id").isNull() | F.col("page_id").eqNullSafe(F.col("response_id")) | (F.octet_length("payload") < least)
    return out.withColumn("response_id", F.when(~own, F.col("response_id")))


def write_packages(pages: DataFrame, package_bytes: int = PACKAGE_BYTES) -> DataFrame:
    """(package, content) rows: each ZIP package with about `package_bytes` of payload."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0

        def flush() -> pa.RecordBatch:
            body = pack(held)
            name = hashlib.sha1(body).hexdigest() + ".zip"
            return pa.RecordBatch.from_arrays([pa.array([name]), pa.array([body], pa.binary())], ["package", "content"])

        for b in batches:
            for page, url, payload, digest, to in zip(*(b.column(c).to_pylist() for c in ("page_id", "url", "payload", "digest", "response_id"))):
                held.append(({"page": page}, make_record(page, url, payload, digest, to, to is not None)))
                size += len(held[-1][1])
                if size >= package_bytes:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    return map_arrow(mark_revisits(pages), run, "package string, content binary")


_OUT = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint"


def _rows(package: Package) -> pa.RecordBatch:
    out = []
    for entry in package.index():
        head, payload = package.record(entry)
        kind, digest = head["warc-type"], head["warc-payload-digest"].removeprefix("sha1:")
        if kind == "response" and hashlib.sha1(payload).hexdigest() != digest:
            raise ValueError("a payload doesn't have its digest")
        full = int(head["http-content-length"])
        if kind == "response" and full != len(payload):
            raise ValueError("a payload doesn't have its length")
        to = page_of(head["warc-refers-to"]) if kind == "revisit" else None
        out.append((page_of(head["warc-record-id"]), full, digest, kind, to))
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())
    cols = [pa.array(c, t) for c, t in zip(zip(*out), kinds)] if out else [pa.array([], t) for t in kinds]
    return pa.RecordBatch.from_arrays(cols, ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])


def read_packages(packages: DataFrame) -> DataFrame:
    """The records of (package, content) rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for body in b.column("content"):
                yield _rows(Package.of_bytes(body.as_py()))

    return map_arrow(packages.select("content"), run, _OUT)


def read_files(spark: SparkSession, uris: list[str]) -> DataFrame:
    """The records of package files by URI; each is opened on an executor and read by ranges."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for uri in b.column("uri"):
                yield _rows(Package.of_uri(uri.as_py()))

    return map_arrow(spark.createDataFrame([(u,) for u in uris], "uri string").repartition(max(1, len(uris))), run, _OUT)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_packages(keep(write_packages(table(spark, sf_dir, "pages").select("page_id", "url", "html")), "warc"))


SQL = f"""
with p as (select page_id, coalesce(html, '') as html from pages),
d as (select page_id, strlen(html)::bigint as payload_bytes, sha1(html) as payload_digest from p),
r as (select *, case when payload_bytes >= {REVISIT_BYTES} then max(page_id) over (partition by payload_digest, payload_bytes) else page_id end as top from d)
select page_id, payload_bytes, payload_digest, case when page_id = top then 'response' else 'revisit' end as record_type,
  case when page_id <> top then top end as refers_to from r
"""
