"""WARC archives as a PySpark Python data source, reader and writer.

Reading: one partition per archive file, or several small files together, planned
on the driver. Equality and IN filters on ``warc_type`` and equality filters on
``target_uri`` and ``record_id`` are pushed down: a record's headers are parsed
first, and the payload of a record that they rule out is neither read nor
decoded. Each record is a gzip member of its own whose extra field holds its
length, so skipping is a seek; members without it (other writers) are inflated
to find their end. Plain, uncompressed archives are read too.

Writing: each task writes archives of about ``rollBytes`` under a folder of the
job; the commit moves those of the attempts that won and deletes the folder, and
an abort deletes it whole, so lost executors and retried tasks leave no trace.

Defined cases: a null payload is empty; a payload below ``least_bytes`` is never
a revisit; of equal payloads the smallest page_id is the response (repeated rows
of one page_id: one row is, the first by url and place in the table); null ids
are largest and written as an empty id; an empty table makes no archive and
reads as no rows; an archive that is cut short or corrupt is an error.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
import zlib
from dataclasses import dataclass

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, In, InputPartition, WriterCommitMessage

from .common import load, scratch_path

READ_SCHEMA = "record_id string, warc_type string, target_uri string, refers_to string, payload_digest string, payload_length long, payload binary, headers map<string,string>"
WRITE_SCHEMA = "record_id string, warc_type string, target_uri string, refers_to string, payload_digest string, payload_length long, payload binary"
DATE = "2024-01-01T00:00:00Z"
#: Bytes of a record that are read to find its headers.
HEAD = 4096


def _filesystem(path: str) -> tuple[pafs.FileSystem, str]:
    if "://" in path or path.startswith("file:"):
        if path.startswith("file:") and not path.startswith("file://"):
            path = "file://" + path[5:]
        return pafs.FileSystem.from_uri(path)
    return pafs.LocalFileSystem(), path


def sha1_base32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_bytes(row: dict) -> bytes:
    """A WARC record: headers, and for a response an HTTP message with the payload."""
    payload = row["payload"] or b""
    if row["warc_type"] == "response":
        http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    else:
        http, payload = b"HTTP/1.1 200 OK\r\n\r\n", b""
    head = [
        "WARC/1.1",
        f"WARC-Type: {row['warc_type']}",
        f"WARC-Record-ID: <urn:page:{row['record_id'] if row['record_id'] is not None else ''}>",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {_line(row['target_uri'])}",
        f"WARC-Payload-Digest: sha1:{row['payload_digest']}",
        f"X-Payload-Length: {row['payload_length']}",
        "Content-Type: application/http;msgtype=response",
        f"Content-Length: {len(http) + len(payload)}",
    ]
    if row["warc_type"] == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{row['refers_to']}>"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + http + payload + b"\r\n\r\n"


def _line(text: str | None) -> str:
    return (text or "").replace("\r", "%0D").replace("\n", "%0A")


def member(data: bytes, level: int = 1) -> bytes:
    """A gzip member that tells its own length in an extra field (subfield 'sl')."""
    pack = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = pack.compress(data) + pack.flush()
    size = 10 + 2 + 4 + 8 + len(body) + 8
    extra = b"sl" + struct.pack("<HII", 8, size & 0xFFFFFFFF, len(data) & 0xFFFFFFFF)
    return b"\x1f\x8b\x08\x04\0\0\0\0\0\xff" + struct.pack("<H", len(extra)) + extra + body + struct.pack("<II", zlib.crc32(data), len(data) & 0xFFFFFFFF)


def parse_head(data: bytes) -> tuple[dict[str, str], int] | None:
    """(headers by lower-case name, length of the head) once the blank line is there."""
    end = data.find(b"\r\n\r\n")
    if end < 0:
        return None
    lines = data[:end].decode("utf-8", "replace").split("\r\n")
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}, end + 4


def _payload(block: bytes) -> bytes:
    at = block.find(b"\r\n\r\n")
    return block[at + 4 :] if block.startswith(b"HTTP/") and at >= 0 else block


def _cut(at: int) -> ValueError:
    return ValueError(f"the record at byte {at} is cut short or corrupt")


def records(file, wanted, with_payload: bool):
    """(headers, payload or None) of the records whose headers are ``wanted``."""
    at, size = 0, file.size()
    while at < size:
        file.seek(at)
        first = file.read(min(HEAD, size - at))
        if first[:2] != b"\x1f\x8b":
            found, whole = parse_head(first), first
            while found is None:
                more = file.read(HEAD)
                if not more:
                    raise _cut(at)
                whole += more
                found = parse_head(whole)
            head, n = found
            length = int(head.get("content-length", 0))
            if at + n + length > size:
                raise _cut(at)
            if wanted(head):
                payload = None
                if with_payload:
                    file.seek(at + n)
                    payload = _payload(file.read(length))
                yield head, payload
            at += n + length + 4
            continue
        length = None
        if len(first) >= 20 and first[3] & 4 and first[12:14] == b"sl":
            length = struct.unpack("<I", first[16:20])[0]
            if at + length > size:
                raise _cut(at)
        inflate = zlib.decompressobj(31)
        text = inflate.decompress(first, 2 * HEAD)
        found = parse_head(text)
        while found is None and not inflate.eof:
            data = inflate.unconsumed_tail or file.read(HEAD)
            if not data:
                raise _cut(at)
            text += inflate.decompress(data, 2 * HEAD)
            found = parse_head(text)
        if found is None:
            raise _cut(at)
        head, n = found
        keep = wanted(head)
        if length is None or (keep and with_payload):
            parts = [text]
            while not inflate.eof:
                data = inflate.unconsumed_tail or file.read(max(HEAD, (length or HEAD)))
                if not data:
                    raise _cut(at)
                parts.append(inflate.decompress(data))
            if length is None:
                length = file.tell() - at - len(inflate.unused_data)
            text = b"".join(parts) if keep else text
        if keep:
            yield head, _payload(text[n : n + int(head.get("content-length", 0))]) if with_payload else None
        at += length


@dataclass
class _Files(InputPartition):
    paths: list[str]


class WarcReader(DataSourceReader):
    """Options: ``path``; ``payload`` (false: payloads are never decoded); ``groupBytes``, small files read by one task."""

    _PUSHED = {"warc_type": "warc-type", "target_uri": "warc-target-uri", "record_id": "warc-record-id"}

    def __init__(self, options):
        self.path = options["path"]
        self.with_payload = options.get("payload", "true").lower() != "false"
        self.group = int(options.get("groupbytes", options.get("groupBytes", 64 << 20)))
        self.asked: list[tuple[str, frozenset]] = []

    def pushFilters(self, filters):
        for f in filters:
            name = f.attribute[0] if isinstance(f, EqualTo | In) and len(f.attribute) == 1 else None
            if name in self._PUSHED:
                self.asked.append((name, frozenset([f.value] if isinstance(f, EqualTo) else f.value)))
            else:
                yield f

    def partitions(self):
        found, root = _filesystem(self.path)
        info = found.get_file_info(pafs.FileSelector(root, recursive=True, allow_not_found=True)) if found.get_file_info(root).type != pafs.FileType.File else [found.get_file_info(root)]
        files = sorted(((x.path, x.size) for x in info if x.is_file and x.path.endswith((".warc", ".warc.gz"))), key=lambda x: x[0])
        groups: list[_Files] = []
        size = self.group
        for path, n in files:
            if size + n > self.group or not groups:
                groups.append(_Files([]))
                size = 0
            groups[-1].paths.append(path)
            size += n
        return groups or [_Files([])]

    def read(self, partition):
        found, _ = _filesystem(self.path)
        asked = [(self._PUSHED[n], v) for n, v in self.asked]

        def value(head, name):
            v = head.get(name)
            return _id(v) if name == "warc-record-id" else v

        wanted = lambda head: all(value(head, n) in v for n, v in asked)
        for path in partition.paths:
            with found.open_input_file(path) as file:
                for h, payload in records(file, wanted, self.with_payload):
                    digest = h.get("warc-payload-digest")
                    yield (_id(h.get("warc-record-id")), h.get("warc-type"), h.get("warc-target-uri"), _id(h.get("warc-refers-to")), digest.split(":", 1)[-1] if digest else None, int(h["x-payload-length"]) if "x-payload-length" in h else None, payload, h)


def _id(text: str | None) -> str | None:
    return text.strip("<>").rsplit(":", 1)[-1] if text else None


@dataclass
class _Written(WriterCommitMessage):
    names: list[str]


class WarcWriter(DataSourceArrowWriter):
    """Options: ``path``; ``rollBytes``, the size at which a task begins another archive."""

    def __init__(self, options):
        self.path = options["path"]
        self.roll = int(options.get("rollbytes", options.get("rollBytes", 256 << 20)))
        self.job = f"_temporary-{uuid.uuid4().hex}"

    def write(self, iterator):
        from pyspark import TaskContext

        found, root = _filesystem(self.path)
        found.create_dir(f"{root}/{self.job}", recursive=True)
        names, out = [], None
        try:
            for batch in iterator:
                for row in batch.to_pylist():
                    if out is None:
                        names.append(f"part-{TaskContext.get().partitionId():06d}-{len(names):04d}-{uuid.uuid4().hex}.warc.gz")
                        out, size = found.open_output_stream(f"{root}/{self.job}/{names[-1]}.tmp", compression=None), 0
                    data = member(record_bytes(row))
                    out.write(data)
                    size += len(data)
                    if size >= self.roll:
                        out.close()
                        out = None
        finally:
            if out is not None:
                out.close()
        return _Written(names)

    def commit(self, messages):
        found, root = _filesystem(self.path)
        for m in messages:
            for name in m.names if m is not None else ():
                found.move(f"{root}/{self.job}/{name}.tmp", f"{root}/{name}")
        self._clear(found, root)

    def abort(self, messages):
        self._clear(*_filesystem(self.path))

    def _clear(self, found, root):
        if found.get_file_info(f"{root}/{self.job}").type == pafs.FileType.Directory:
            found.delete_dir(f"{root}/{self.job}")


class WarcSource(DataSource):
    @classmethod
    def name(cls):
        return "warc"

    def schema(self):
        return READ_SCHEMA

    def reader(self, schema):
        return WarcReader(self.options)

    def writer(self, schema, overwrite):
        return WarcWriter(self.options)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(WarcSource)


def page_records(pages: DataFrame, least_bytes: int = 0, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Rows of WRITE_SCHEMA: one response for each payload, revisits for its other pages.

    Payloads stay with their rows; what is grouped is digests. The hash of the
    payload is computed once by Spark and again as SHA-1 when it is written.
    """
    html = F.coalesce(F.col(html_col), F.lit(""))
    # The row's place tells repeats of one row apart.
    p = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), F.encode(html, "UTF-8").alias("payload"), F.monotonically_increasing_id().alias("place"))
    p = p.withColumn("n", F.octet_length("payload").cast("long")).withColumn("d", F.sha1("payload"))
    first = p.select("d", "n", "id", "url", "place").where(F.col("n") >= least_bytes).groupBy("d").agg(F.min(F.struct(F.col("id").isNull().alias("unknown"), "id", "url", "place")).alias("first"), F.count("*").alias("rows"), F.first("n").alias("__n"))
    first = first.where("rows > 1").withColumnsRenamed({"d": "__d"})
    # The key has the length too, so both sides are dealt anew and a hot payload can be split.
    p = with_base32(p, "d", "b32")
    j = p.join(first, (p["d"] == first["__d"]) & (p["n"] == first["__n"]), "left")
    again = F.col("first").isNotNull() & (F.col("place") != F.col("first.place"))
    return j.select(
        F.col("id").cast("string").alias("record_id"),
        F.when(again, "revisit").otherwise("response").alias("warc_type"),
        F.col("url").alias("target_uri"),
        F.when(again, F.coalesce(F.col("first.id").cast("string"), F.lit(""))).alias("refers_to"),
        F.col("b32").alias("payload_digest"),
        F.col("n").alias("payload_length"),
        F.when(~again, F.col("payload")).alias("payload"),
    )


def with_base32(df: DataFrame, hex_col: str, name: str) -> DataFrame:
    """Adds the base32 of a SHA-1 in hex: 160 bits are 32 groups of five, without padding.

    The bits are a column of their own, so that they are computed once.
    """
    bits = F.concat(*[F.lpad(F.conv(F.substring(hex_col, 8 * i + 1, 8), 16, 2), 32, "0") for i in range(5)])
    letters = F.lit("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567")
    digit = lambda i: F.substring(letters, F.conv(F.substring("__bits", 5 * i + 1, 5), 2, 10).cast("int") + 1, F.lit(1))
    return df.withColumn("__bits", bits).withColumn(name, F.concat(*[digit(i) for i in range(32)])).drop("__bits")


def write_archives(rows: DataFrame, path: str) -> None:
    register(rows.sparkSession)
    rows.write.format("warc").mode("append").option("path", path).save()


def read_archives(spark: SparkSession, path: str, payload: bool = True) -> DataFrame:
    register(spark)
    return spark.read.format("warc").option("path", path).option("payload", str(payload).lower()).load()


OP10_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
d AS (SELECT page_id, strlen(h)::BIGINT AS n, sha1(h) AS x, min(page_id) OVER (PARTITION BY h) AS first FROM p)
SELECT page_id, n AS payload_bytes,
       list_aggregate(list_transform(range(8), lambda i: list_aggregate(list_transform(range(4), lambda j:
         substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ((('0x' || substr(x, 5 * i::INT + 1, 5))::BIGINT >> (15 - 5 * j::INT)) & 31)::INT + 1, 1)), 'string_agg', '')), 'string_agg', '') AS payload_digest,
       CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id <> first THEN first END AS refers_to
FROM d
"""


def op10_warc(spark, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "warc")
    write_archives(page_records(load(spark, sf_dir, "pages")), path)
    back = read_archives(spark, path)
    response = F.col("warc_type") == "response"
    back = with_base32(back.withColumn("__sha", F.when(response, F.sha1("payload"))), "__sha", "__own")
    return back.select(
        F.col("record_id").cast("long").alias("page_id"),
        F.when(response, F.octet_length("payload").cast("long")).otherwise(F.col("payload_length")).alias("payload_bytes"),
        F.when(response, F.col("__own")).otherwise(F.col("payload_digest")).alias("payload_digest"),
        F.col("warc_type").alias("record_type"),
        F.col("refers_to").cast("long").alias("refers_to"),
    )
