"""WARC archives as a Python data source: ``spark.read.format("archive")`` and ``df.write.format("archive")``.

Reading plans one partition per file, reads the header block of each record first and decides by it: predicates on record
type and header columns are taken over from Spark (or the ``types`` option), and the payload of a record is decoded only if
its type is named in ``payload`` ("all", "none" or a list of types). In gzip files each record is a member whose header names
the member's sizes, so unwanted records are passed over without inflating them; members of other writers, of one record or
of many, are inflated and skipped through. HTTP heads may have any length. Folders are reached through pyarrow's file systems.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, In, InputPartition, IsNotNull, WriterCommitMessage

from .common import Scratch

FORMAT = "archive"
SCHEMA = "record_type string, record_id string, target_uri string, refers_to string, payload_digest string, payload_bytes bigint, payload binary, file string"
FIELDS = {"record_type": "warc-type", "record_id": "warc-record-id", "target_uri": "warc-target-uri", "refers_to": "warc-refers-to", "payload_digest": "warc-payload-digest"}
ARROW = pa.schema([("record_type", pa.string()), ("record_id", pa.string()), ("target_uri", pa.string()), ("refers_to", pa.string()), ("payload_digest", pa.string()), ("payload_bytes", pa.int64()), ("payload", pa.binary()), ("file", pa.string())])
BATCH_BYTES = 8 << 20


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _open(path: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(path) if ":/" in path else (pafs.LocalFileSystem(), path)


def _clean(value: str | None) -> str:
    """A header value cannot hold line ends or other control characters."""
    return "".join(c if c >= " " and c != "\x7f" else f"%{ord(c):02X}" for c in value or "")


def record(record_type: str, record_id: str, uri: str | None, payload: bytes | None, size: int, digest: str, refers_to: str | None) -> bytes:
    """A response with its HTTP block, or a revisit whose HTTP head still states the size of the payload."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    block = http + (payload or b"") if record_type == "response" else http
    head = [
        "WARC/1.1", f"WARC-Type: {record_type}", f"WARC-Record-ID: <{_clean(record_id)}>", "WARC-Date: 1970-01-01T00:00:00Z",
        f"WARC-Target-URI: {_clean(uri)}", f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http; msgtype=response",
    ]
    if record_type == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <{_clean(refers_to)}>"]
    return ("\r\n".join([*head, f"Content-Length: {len(block)}"]) + "\r\n\r\n").encode() + block + b"\r\n\r\n"


def gzip_member(data: bytes, level: int = 6) -> bytes:
    """A gzip member whose extra field 'SL' holds its compressed and its plain size."""
    packer = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = packer.compress(data) + packer.flush()
    size = 10 + 2 + 12 + len(body) + 8
    head = b"\x1f\x8b\x08\x04" + b"\0" * 4 + b"\0\xff" + struct.pack("<H2sHII", 12, b"SL", 8, size & 0xFFFFFFFF, len(data) & 0xFFFFFFFF)
    return head + body + struct.pack("<II", zlib.crc32(data), len(data) & 0xFFFFFFFF)


class _Plain:
    """A source of records in a plain file."""

    def __init__(self, file):
        self.file, self.buffer = file, b""

    def head(self) -> bytes | None:
        while (end := self.buffer.find(b"\r\n\r\n")) < 0:
            more = self.file.read(1 << 16)
            if not more:
                if self.buffer.strip():
                    raise ValueError("an archive ends inside a record's header")
                return None
            self.buffer = (self.buffer + more).lstrip(b"\r\n") if not self.buffer.strip(b"\r\n") else self.buffer + more
        head, self.buffer = self.buffer[:end], self.buffer[end + 4 :]
        return head

    def block(self, size: int) -> bytes:
        if len(self.buffer) < size:
            self.buffer += self.file.read(size - len(self.buffer))
        if len(self.buffer) < size:
            raise ValueError("an archive ends inside a record")
        out, self.buffer = self.buffer[:size], self.buffer[size:]
        return out

    def end(self, left: int) -> None:
        keep = min(left, len(self.buffer))
        self.buffer = self.buffer[keep:]
        if left > keep:
            self.file.seek(self.file.tell() + left - keep)
        self.buffer = self.buffer.lstrip(b"\r\n")


class _Members:
    """A source of records in a file of gzip members.

    A member may hold any number of records. One that states its sizes and holds a single record is passed over without
    inflating the rest of it.
    """

    def __init__(self, file):
        self.file, self.raw = file, b""
        self.inflate, self.plain = None, bytearray()

    def _more(self) -> bool:
        got = self.file.read(1 << 16)
        self.raw += got
        return bool(got)

    def _open(self) -> bool:
        while len(self.raw) < 24 and self._more():
            pass
        if not self.raw:
            return False
        self.member = self.plain_size = None
        if len(self.raw) >= 24 and self.raw[3] & 4 and self.raw[12:14] == b"SL":
            self.member, self.plain_size = struct.unpack("<II", self.raw[16:24])
        # ``taken``: bytes of the file given to the inflater; ``made``: bytes that it has given
        self.taken, self.made, self.inflate = 0, 0, zlib.decompressobj(31)
        return True

    def _inflate(self, most: int) -> bool:
        if self.inflate.eof:
            return False
        data = self.inflate.unconsumed_tail
        if not data:
            if not self.raw and not self._more():
                return False
            data, self.raw = self.raw[: 1 << 15], self.raw[1 << 15 :]
            self.taken += len(data)
        out = self.inflate.decompress(data, most)
        self.made += len(out)
        self.plain += out
        return True

    def head(self) -> bytes | None:
        while self.inflate is not None or self._open():
            while self.plain[:1] in (b"\r", b"\n"):
                del self.plain[: len(self.plain) - len(self.plain.lstrip(b"\r\n"))]
            end = self.plain.find(b"\r\n\r\n") if self.plain else -1
            if end >= 0:
                head = bytes(self.plain[:end])
                del self.plain[: end + 4]
                self.at = self.made - len(self.plain)  # where the record's block begins in the member
                return head
            if self._inflate(1 << 12):
                continue
            if self.plain or not self.inflate.eof:
                raise ValueError("an archive ends inside a record's header")
            self.raw, self.inflate = self.inflate.unused_data + self.raw, None
        return None

    def block(self, size: int) -> bytes:
        while len(self.plain) < size and self._inflate(max(1 << 12, size - len(self.plain))):
            pass
        if len(self.plain) < size:
            raise ValueError("an archive ends inside a record")
        out = bytes(self.plain[:size])
        del self.plain[:size]
        return out

    def end(self, left: int) -> None:
        place = self.made - len(self.plain)
        if self.member is not None and place + left + 4 == self.plain_size:
            rest = (self.inflate.unused_data if self.inflate.eof else self.inflate.unconsumed_tail) + self.raw
            skip = self.member - self.taken + len(rest) - len(self.raw)
            if skip > len(rest):
                self.file.seek(self.file.tell() + skip - len(rest))
            self.raw, self.inflate = rest[skip:], None
            self.plain.clear()
            return
        while left:
            part = min(left, len(self.plain))
            del self.plain[:part]
            left -= part
            if left and not self._inflate(1 << 16):
                raise ValueError("an archive ends inside a record")


def _http_head(source: _Plain | _Members, size: int) -> tuple[bytes, int]:
    """Bytes of a block up to the blank line at least, and where its payload begins; without such a line all is payload."""
    first = source.block(min(size, 1 << 12))
    while (at := first.find(b"\r\n\r\n")) < 0 and len(first) < size:
        first += source.block(min(size - len(first), len(first)))
    return first, at + 4 if at >= 0 else 0


def _fields(head: bytes) -> dict[str, str]:
    out = {}
    for line in head.decode("utf-8", "replace").split("\r\n")[1:]:
        name, _, value = line.partition(":")
        out[name.strip().lower()] = value.strip()
    return out


def _bare(value: str | None) -> str | None:
    return value[1:-1] if value and value.startswith("<") and value.endswith(">") else value


def read_records(file, name: str, tests: list[tuple[str, set]], payload: str, verify: bool) -> Iterator[dict]:
    source = _Members(file) if name.endswith(".gz") else _Plain(file)
    wanted = None if payload == "all" else set(payload.split(",")) - {"none"}
    while (head := source.head()) is not None:
        fields = _fields(head)
        size = int(fields.get("content-length") or 0)
        row = {c: fields.get(f) for c, f in FIELDS.items()}
        row["record_id"], row["refers_to"] = _bare(row["record_id"]), _bare(row["refers_to"])
        row["payload_digest"] = (row["payload_digest"] or "").partition(":")[2] or None
        if any(row.get(c) not in values for c, values in tests):
            source.end(size)
            continue
        row |= {"payload": None, "payload_bytes": None, "file": name}
        first, cut = _http_head(source, size) if "http" in fields.get("content-type", "") else (b"", 0)
        left = size - len(first)
        if cut:
            stated = _fields(first[: cut - 4]).get("content-length")
            row["payload_bytes"] = int(stated) if stated else None
        if (wanted is None or row["record_type"] in wanted) and row["record_type"] != "revisit":
            row["payload"] = first[cut:] + source.block(left)
            row["payload_bytes"], left = len(row["payload"]), 0
            if verify and row["payload_digest"] and base32_sha1(row["payload"]) != row["payload_digest"]:
                raise ValueError(f"payload of {row['record_id']} in {name} doesn't have the digest stated")
        elif row["payload_bytes"] is None:
            row["payload_bytes"] = size - cut
        source.end(left)
        yield row


class FilePartition(InputPartition):
    def __init__(self, path: str):
        self.path = path


class ArchiveReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path = options["path"]
        self.payload = options.get("payload", "all")
        self.verify = options.get("verify", "true").lower() == "true"
        self.tests: list[tuple[str, set]] = [("record_type", set(options["types"].split(",")))] if options.get("types") else []

    def pushFilters(self, filters):
        for f in filters:
            column = f.attribute[0] if len(f.attribute) == 1 else None
            if isinstance(f, EqualTo) and column in FIELDS:
                self.tests.append((column, {f.value}))
            elif isinstance(f, In) and column in FIELDS:
                self.tests.append((column, set(f.value)))
            elif not (isinstance(f, IsNotNull) and column in ("record_type", "record_id")):
                yield f

    def partitions(self):
        fs, root = _open(self.path)
        found = fs.get_file_info(pafs.FileSelector(root, recursive=True, allow_not_found=True))
        return [FilePartition(i.path) for i in sorted(found, key=lambda i: -(i.size or 0)) if i.is_file and i.path.endswith((".warc", ".warc.gz"))] or [FilePartition("")]

    def read(self, partition):
        if not partition.path:
            return
        fs, _ = _open(self.path)
        rows, size = [], 0
        with fs.open_input_file(partition.path) as file:
            for row in read_records(file, partition.path, self.tests, self.payload, self.verify):
                rows.append(row)
                size += 500 + len(row["payload"] or b"")
                if size >= BATCH_BYTES:
                    yield pa.RecordBatch.from_pylist(rows, ARROW)
                    rows, size = [], 0
        if rows:
            yield pa.RecordBatch.from_pylist(rows, ARROW)


@dataclass
class Written(WriterCommitMessage):
    files: list[str]


class ArchiveWriter(DataSourceArrowWriter):
    """Files of at most ``file_bytes`` (before compression) per task; those of failed tasks are removed on abort."""

    def __init__(self, options: dict):
        self.path, self.limit = options["path"], int(options.get("file_bytes", 256 << 20))
        self.gzip = options.get("compression", "gzip") == "gzip"

    def write(self, batches):
        fs, root = _open(self.path)
        fs.create_dir(root, recursive=True)
        files, out, size = [], None, 0
        try:
            for batch in batches:
                for r in batch.to_pylist():
                    if out is None or size >= self.limit:
                        if out is not None:
                            out.close()
                        files.append(f"{root}/part-{uuid.uuid4().hex}.warc{'.gz' if self.gzip else ''}")
                        out, size = fs.open_output_stream(files[-1], compression=None), 0
                    data = record(r["record_type"], r["record_id"], r["target_uri"], r["payload"], r["payload_bytes"], r["payload_digest"], r["refers_to"])
                    out.write(gzip_member(data) if self.gzip else data)
                    size += len(data)
        finally:
            if out is not None:
                out.close()
        return Written(files)

    def abort(self, messages):
        fs, _ = _open(self.path)
        for m in messages:
            for f in m.files if m else ():
                fs.delete_file(f)


class ArchiveSource(DataSource):
    @classmethod
    def name(cls):
        return FORMAT

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return ArchiveReader(dict(self.options))

    def writer(self, schema, overwrite):
        return ArchiveWriter(dict(self.options))


def _digest_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        payload = [(h or "").encode("utf-8", "surrogatepass") for h in batch.column("html").to_pylist()]
        yield pa.RecordBatch.from_arrays(
            [batch.column("page_id"), batch.column("row_hash"), pa.array([len(p) for p in payload], pa.int64()), pa.array([base32_sha1(p) for p in payload])],
            ["page_id", "row_hash", "payload_bytes", "payload_digest"],
        )


def _bodies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ["record_type", "record_id", "target_uri", "payload", "payload_bytes", "payload_digest", "refers_to"]
    for batch in batches:
        column = {c: batch.column(c).to_pylist() for c in batch.schema.names}
        payload = [(h or "").encode("utf-8", "surrogatepass") if t == "response" else None for h, t in zip(column["html"], column["record_type"], strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column("record_type"), batch.column("record_id"), batch.column("url"), pa.array(payload, pa.binary()), batch.column("payload_bytes"), batch.column("payload_digest"), batch.column("refers_to")], names)


def write_archives(pages: DataFrame, path: str, least_bytes: int = 0, compression: str = "gzip") -> None:
    """Write a record per row of (page_id, url, html); of equal payloads of ``least_bytes`` at least one is kept as response.

    That is the one with the largest page_id; rows that repeat it are responses too. A null html is an empty payload; a null
    page_id makes a record ``urn:page:`` that is a response only if no row with its payload has an id. Payloads never move by
    their digest: only ids and digests are grouped, then the page_id finds its payload again.
    """
    spark = pages.sparkSession
    spark.dataSource.register(ArchiveSource)
    scratch = Scratch(spark, "archive-plan")
    source = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    source = source.withColumn("row_hash", F.xxhash64("url", "html"))
    slim = source.select("page_id", "row_hash", "html").mapInArrow(_digest_rows, "page_id bigint, row_hash bigint, payload_bytes bigint, payload_digest string").distinct()
    slim = scratch.write(slim, "slim")
    best = scratch.write(slim.where(F.col("payload_bytes") >= least_bytes).groupBy("payload_digest").agg(F.max("page_id").alias("best")), "best")
    typed = slim.join(best, "payload_digest", "left")
    response = F.col("best").isNull() | F.col("page_id").eqNullSafe(F.col("best"))
    urn = lambda c: F.concat(F.lit("urn:page:"), F.coalesce(c.cast("string"), F.lit("")))
    typed = typed.select("page_id", "row_hash", "payload_bytes", "payload_digest", F.when(response, "response").otherwise("revisit").alias("record_type"), F.when(~response, urn(F.col("best"))).alias("refers_to"))
    typed = scratch.write(typed, "typed").select(F.col("page_id").alias("own_id"), F.col("row_hash").alias("own_hash"), "payload_bytes", "payload_digest", "record_type", "refers_to")
    joined = source.join(typed, (F.col("row_hash") == F.col("own_hash")) & F.col("page_id").eqNullSafe(F.col("own_id")))
    records = joined.select("record_type", urn(F.col("page_id")).alias("record_id"), "url", "html", "payload_bytes", "payload_digest", "refers_to")
    records = records.mapInArrow(_bodies, "record_type string, record_id string, target_uri string, payload binary, payload_bytes bigint, payload_digest string, refers_to string")
    records.write.format(FORMAT).option("compression", compression).mode("append").save(path)
    scratch.drop()


def read_archives(spark: SparkSession, path: str, payload: str = "all", types: str | None = None) -> DataFrame:
    """Records below ``path``; ``payload``: whose payloads to decode. Filters on header columns are pushed into the reader.

    Spark asks Python sources for pushed filters only if its setting says so, so that setting of the session is turned on.
    """
    spark.dataSource.register(ArchiveSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    reader = spark.read.format(FORMAT).option("payload", payload)
    return (reader.option("types", types) if types else reader).load(path)
