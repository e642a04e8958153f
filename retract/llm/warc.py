"""WARC as a Spark data source and sink, format name "warc".

Reading plans partitions of about `maxPartitionBytes` by byte range; the reader of a range starts at the first record (of a compressed file: gzip member) that begins in it
and ends with the last one that does. In a plain file it gets there from header to header, seeking over payloads, so a payload that looks like a record is never taken for one and
ranges don't change the result. A gzip member may hold one record, many, or the whole file; `at` is where the record, or its member, begins. Predicates on record type and header
columns are pushed to the reader: it parses the header of a record first and, if it fails, passes over the payload (by seeking, or by inflating into
nothing) without decoding it. `payload=false` passes over all payloads.

Defined cases: a directory without files, or a file without records, gives an empty result; a record that breaks off gives a null payload; a
missing header gives null; ties (equal records) are rows of their own; a payload is read whole, however long, and takes about three times its size while it is read; text that isn't UTF-8 is read with replacement characters; repeated headers keep the first value; an empty payload is an
empty text. The sink writes null cells of header columns as no header, a null payload as an empty one, line ends in header values as blanks,
a null record type as "resource", and columns that it has no header for as X-Field-<name>, which come back in `fields`.
"""

from __future__ import annotations

import io
import re
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import (
    DataSource,
    DataSourceArrowWriter,
    DataSourceReader,
    EqualNullSafe,
    EqualTo,
    Filter,
    GreaterThan,
    GreaterThanOrEqual,
    In,
    InputPartition,
    IsNotNull,
    LessThan,
    LessThanOrEqual,
    StringContains,
    StringEndsWith,
    StringStartsWith,
    WriterCommitMessage,
)

from retract.llm import arrays as A

HEADERS = {"record_type": "warc-type", "record_id": "warc-record-id", "target_uri": "warc-target-uri", "record_date": "warc-date", "content_type": "content-type", "content_length": "content-length"}
SCHEMA = "record_type string, record_id string, target_uri string, record_date string, content_type string, content_length bigint, http_status int, fields map<string,string>, payload string, file string, at bigint"
ARROW = pa.schema([(c, pa.int64() if c == "content_length" else pa.string()) for c in HEADERS] + [("http_status", pa.int32()), ("fields", pa.map_(pa.string(), pa.string())), ("payload", pa.string()), ("file", pa.string()), ("at", pa.int64())])
CHUNK, HOP = 1 << 16, 1 << 12
HEAD = re.compile(rb"WARC/\d[\d.]*\r\n[\w-]+ *:")
TESTS = {
    EqualTo: lambda x, v: x == v, EqualNullSafe: lambda x, v: x == v, In: lambda x, v: x in v, GreaterThan: lambda x, v: x > v, GreaterThanOrEqual: lambda x, v: x >= v,
    LessThan: lambda x, v: x < v, LessThanOrEqual: lambda x, v: x <= v, StringStartsWith: lambda x, v: x.startswith(v), StringEndsWith: lambda x, v: x.endswith(v), StringContains: lambda x, v: v in x, IsNotNull: lambda x, v: True,
}


def file_system(path: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (pafs.LocalFileSystem(), path)


@dataclass
class Range(InputPartition):
    file: str
    lo: int
    hi: int


class Bytes:
    """A file read forward with some look-ahead, inflated member by member if it is compressed."""

    def __init__(self, file, size: int, packed: bool):  # noqa: ANN001
        self.file, self.size, self.packed = file, size, packed

    def next_start(self, at: int) -> int:
        """First record that begins at or after `at`, or the size."""
        mark = b"\x1f\x8b\x08" if self.packed else b"WARC/"
        base, data = max(0, at - 4), b""
        while base < self.size:
            self.file.seek(base)
            data = self.file.read(1 << 20)
            k = data.find(mark, at - base if at > base else 0)
            while k >= 0:
                if self.begins(base + k):
                    return base + k
                k = data.find(mark, k + 1)
            if len(data) < 1 << 20:
                break
            base += len(data) - 8
            at = max(at, base + 4)
        return self.size

    def begins(self, at: int) -> bool:
        """Whether a record can begin here: for packed files a gzip member whose text starts with a record header."""
        self.file.seek(at)
        if self.packed:
            try:
                return bool(HEAD.match(zlib.decompressobj(31).decompress(self.file.read(4096), 4096)))
            except zlib.error:
                return False
        if self.file.read(6) != b"WARC/1":
            return False
        if at == 0:
            return True
        self.file.seek(max(0, at - 4))
        return self.file.read(min(4, at)) == b"\r\n\r\n"


class Member:
    """The bytes of one gzip member, or of a plain file from one record on; `end` is where the member ended in the file."""

    def __init__(self, source: Bytes, at: int, chunk: int = CHUNK):
        self.source, self.buffer, self.done, self.end, self.chunk = source, b"", False, at, chunk
        source.file.seek(at)
        self.inflate = zlib.decompressobj(31) if source.packed else None

    def more(self) -> bool:
        if self.done:
            return False
        raw = self.source.file.read(self.chunk)
        if not raw:
            self.done = True
            return False
        if self.inflate is None:
            self.buffer += raw
        else:
            try:
                self.buffer += self.inflate.decompress(raw)
            except zlib.error:
                self.done, self.end = True, self.source.size
                return False
            self.end += len(raw) - len(self.inflate.unused_data)
            self.done = self.inflate.eof
        return True

    def header(self) -> bytes | None:
        """The next header, after any line ends; None where there is none."""
        self.buffer = self.buffer.lstrip(b"\r\n")
        while not self.buffer:
            if not self.more():
                return None
            self.buffer = self.buffer.lstrip(b"\r\n")
        while len(self.buffer) < 5 and self.more():
            pass
        if self.buffer[:5] != b"WARC/":
            return None
        while (k := self.buffer.find(b"\r\n\r\n")) < 0:
            if not self.more():
                return None
        out, self.buffer = self.buffer[:k], self.buffer[k + 4 :]
        return out

    def take(self, n: int) -> bytes | None:
        parts, have = [self.buffer], len(self.buffer)
        while have < n:
            self.buffer = b""
            if not self.more():
                return None
            parts.append(self.buffer)
            have += len(self.buffer)
        whole = b"".join(parts)
        self.buffer = whole[n:]
        return whole[:n]

    def skip(self, n: int) -> None:
        while n > len(self.buffer):
            n -= len(self.buffer)
            self.buffer = b""
            if not self.more():
                return
        self.buffer = self.buffer[n:]

    def drain(self) -> None:
        self.buffer = b""
        while self.more():
            self.buffer = b""


def parsed(raw: bytes) -> dict[str, str]:
    out: dict[str, str] = {}
    for line in raw.decode("utf-8", "replace").split("\r\n")[1:]:
        name, colon, value = line.partition(":")
        if colon:
            out.setdefault(name.strip().lower(), value.strip())
    return out


def cells(head: dict[str, str]) -> dict:
    row: dict = {c: head.get(h) for c, h in HEADERS.items()}
    row["content_length"] = int(row["content_length"]) if (row["content_length"] or "").isdigit() else None
    return row


def following(source: Bytes, end: int) -> int:
    """Where the record after one that ends here begins, in a plain file."""
    at = end + 4
    return at if at >= source.size or source.begins(at) else source.next_start(at)


def first_in(source: Bytes, lo: int) -> int:
    """First record or member that begins at or after lo."""
    if source.packed:
        return source.next_start(lo)
    at = source.next_start(0)
    while at < min(lo, source.size):
        member = Member(source, at, HOP)
        head = member.header()
        if head is None:
            at = source.next_start(at + 1)
        else:
            at = following(source, source.file.tell() - len(member.buffer) + (cells(parsed(head))["content_length"] or 0))
    return at


def read_record(member: Member, head: dict[str, str], tests: list[tuple], payload: bool) -> dict | None:
    """The row of a record, or None if a test fails; the member stands behind the payload if the record was wanted whole, else behind its header."""
    row = cells(head)
    if not all(row[c] is not None and test(row[c], v) for c, test, v in tests):
        return None
    body = member.take(row["content_length"] or 0) if payload else None
    row |= {"http_status": None, "fields": {k[8:]: v for k, v in head.items() if k.startswith("x-field-")}, "payload": None}
    if body is not None:
        if body[:5] == b"HTTP/" and (row["content_type"] or "").startswith("application/http"):
            top, _, rest = body.partition(b"\r\n\r\n")
            word = top.split(b"\r\n", 1)[0].split(b" ")
            row["http_status"] = int(word[1]) if len(word) > 1 and word[1].isdigit() else None
            body = rest
        row["payload"] = body.decode("utf-8", "replace")
    return row


def records(part: Range, tests: list[tuple], payload: bool) -> Iterator[dict]:
    fs, path = file_system(part.file)
    size = fs.get_file_info(path).size
    with fs.open_input_file(path) as file:
        source = Bytes(file, size, file.read(2) == b"\x1f\x8b")
        at = first_in(source, part.lo)
        while at < min(part.hi, size):
            member, found = Member(source, at), 0
            while (raw := member.header()) is not None:
                found += 1
                head = parsed(raw)
                length = cells(head)["content_length"] or 0
                begin = source.file.tell() - len(member.buffer)  # of the payload, in a plain file
                row = read_record(member, head, tests, payload)
                if row is not None:
                    yield row | {"file": part.file, "at": at}
                if not source.packed:
                    break
                if row is None or not payload:
                    member.skip(length)
            if not source.packed:
                at = following(source, begin + length) if found else source.next_start(at + 1)
            else:
                member.drain()
                at = member.end if member.end > at and source.begins(member.end) else source.next_start(max(at + 1, member.end))


class WarcReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.most = options["path"], int(options.get("maxpartitionbytes", options.get("maxPartitionBytes", 128 << 20)))
        self.payload = str(options.get("payload", "true")).lower() == "true"
        self.tests: list[tuple] = []

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if type(f) in TESTS and len(f.attribute) == 1 and f.attribute[0] in HEADERS and getattr(f, "value", 0) is not None:
                self.tests.append((f.attribute[0], TESTS[type(f)], getattr(f, "value", None)))
            else:
                yield f

    def partitions(self) -> list[Range]:
        fs, path = file_system(self.path)
        info = fs.get_file_info(path)
        files = [info] if info.type == pafs.FileType.File else fs.get_file_info(pafs.FileSelector(path, recursive=True)) if info.type == pafs.FileType.Directory else []
        scheme = self.path[: len(self.path) - len(path)] if self.path.endswith(path) else ""
        out = []
        for f in sorted(files, key=lambda f: f.path):
            name = f.path.rsplit("/", 1)[-1]
            if f.type == pafs.FileType.File and f.size and name[0] not in "._" and (name.endswith(".warc") or name.endswith(".warc.gz")):
                out += [Range(scheme + f.path, lo, min(lo + self.most, f.size)) for lo in range(0, f.size, self.most)]
        return out or [Range("", 0, 0)]

    def read(self, part: Range) -> Iterator[pa.RecordBatch]:
        if not part.file:
            return
        rows, held = [], 0
        for row in records(part, self.tests, self.payload):
            rows.append(row)
            held += len(row["payload"] or "") + 200
            if held > 8 << 20:
                yield pa.RecordBatch.from_pylist([r | {"fields": list(r["fields"].items())} for r in rows], schema=ARROW)
                rows, held = [], 0
        if rows:
            yield pa.RecordBatch.from_pylist([r | {"fields": list(r["fields"].items())} for r in rows], schema=ARROW)


def clean(value: object) -> str:
    return " ".join(str(value).splitlines())


def record(row: dict) -> bytes:
    """One record; a response gets an HTTP head."""
    kind = row.get("record_type") or "resource"
    body = (row.get("payload") or "").encode()
    if kind == "response":
        body = b"HTTP/1.1 %d OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % (row.get("http_status") or 200, len(body)) + body
    head = {
        "WARC-Type": kind, "WARC-Record-ID": row.get("record_id") or f"<urn:uuid:{uuid.uuid4()}>", "WARC-Date": row.get("record_date") or "1970-01-01T00:00:00Z", "WARC-Target-URI": row.get("target_uri"),
        "Content-Type": row.get("content_type") or ("application/http; msgtype=response" if kind == "response" else "text/plain"), "Content-Length": len(body),
    } | {f"X-Field-{k}": v for k, v in row.items() if k not in HEADERS and k not in ("payload", "http_status", "fields", "file", "at")}
    lines = [f"{k}: {clean(v)}" for k, v in head.items() if v is not None]
    return ("WARC/1.1\r\n" + "\r\n".join(lines) + "\r\n\r\n").encode() + body + b"\r\n\r\n"


@dataclass
class Written(WriterCommitMessage):
    name: str


class WarcWriter(DataSourceArrowWriter):
    def __init__(self, options: dict, overwrite: bool):
        self.path, self.level = options["path"], int(options.get("level", 1))
        fs, path = file_system(self.path)
        if overwrite and fs.get_file_info(path).type == pafs.FileType.Directory:
            fs.delete_dir_contents(path)
        fs.create_dir(path, recursive=True)

    def write(self, batches: Iterator[pa.RecordBatch]) -> Written:
        fs, path = file_system(self.path)
        name = f"part-{uuid.uuid4().hex}.warc.gz"
        with fs.open_output_stream(f"{path}/.{name}", compression=None) as out:
            out.write(self.squeezed(record({"record_type": "warcinfo", "content_type": "application/warc-fields", "payload": "format: WARC File Format 1.1\r\n"})))
            for b in batches:
                for row in b.to_pylist():
                    out.write(self.squeezed(record(row)))
        return Written(name)

    def squeezed(self, raw: bytes) -> bytes:
        c = zlib.compressobj(self.level, zlib.DEFLATED, 31)
        return c.compress(raw) + c.flush()

    def commit(self, messages: list) -> None:
        fs, path = file_system(self.path)
        for m in messages:
            if m:
                fs.move(f"{path}/.{m.name}", f"{path}/{m.name}")

    def abort(self, messages: list) -> None:
        fs, path = file_system(self.path)
        for m in messages:
            if m and fs.get_file_info(f"{path}/.{m.name}").type == pafs.FileType.File:
                fs.delete_file(f"{path}/.{m.name}")


class WarcDataSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "warc"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> WarcReader:  # noqa: ANN001
        return WarcReader(self.options)

    def writer(self, schema, overwrite: bool) -> WarcWriter:  # noqa: ANN001
        return WarcWriter(self.options, overwrite)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a setting of the session, not one fixed at start
    spark.dataSource.register(WarcDataSource)


def archive(pages: DataFrame, path: str) -> None:
    """Write pages as one request and one response record each, with the page id as a field."""
    register(A.bounded(pages).sparkSession)
    request = F.concat(F.lit("GET "), F.coalesce("url", F.lit("/")), F.lit(" HTTP/1.1\r\n\r\n"))
    kinds = F.explode(F.array(F.struct(F.lit("request").alias("record_type"), request.alias("payload")), F.struct(F.lit("response").alias("record_type"), F.col("html").alias("payload"))))
    rows = pages.select(F.col("page_id").alias("page_id"), F.col("url").alias("target_uri"), kinds.alias("r")).select("r.record_type", "target_uri", "r.payload", "page_id")
    rows.write.format("warc").mode("append").save(path)


def pages(spark: SparkSession, path: str) -> DataFrame:
    """page_id, url, html of the response records."""
    register(spark)
    rows = spark.read.format("warc").load(path).where("record_type = 'response'")
    return rows.select(F.col("fields")["page_id"].cast("bigint").alias("page_id"), F.col("target_uri").alias("url"), F.col("payload").alias("html"))
