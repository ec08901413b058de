"""WARC archives: a task-parallel writer with revisit records, and a Python data source that reads headers first."""

from __future__ import annotations

import hashlib
import io
import json
import re
import struct
import uuid
import zlib
from dataclasses import dataclass

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, In, InputPartition

from .common import batch, new_path, open_fs, staged, utf8

#: Payloads below this many bytes are always stored.
SMALLEST = 100
FILE_BYTES, PARTITION_BYTES, INDEX = 1 << 28, 1 << 26, "_files.json"
#: Fixed value of the format: the profile of revisits to an identical payload.
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2000-01-01T00:00:00Z"
BREAKS = re.compile(r"[\x00-\x20\x7f]")
SCHEMA = "file string, offset long, record_type string, record_id string, target_uri string, page_id long, payload_digest string, payload_bytes long, refers_to long, content_length long, headers map<string,string>, payload binary"
ARROW = pa.schema([("file", pa.string()), ("offset", pa.int64()), ("record_type", pa.string()), ("record_id", pa.string()), ("target_uri", pa.string()), ("page_id", pa.int64()), ("payload_digest", pa.string()), ("payload_bytes", pa.int64()), ("refers_to", pa.int64()), ("content_length", pa.int64()), ("headers", pa.map_(pa.string(), pa.string())), ("payload", pa.binary())])
#: Columns whose filters are decided by a record's header, and the header fields that hold them.
HEADER_OF = {"record_type": "warc-type", "record_id": "warc-record-id", "target_uri": "warc-target-uri", "page_id": "x-page-id", "payload_digest": "warc-payload-digest", "refers_to": "x-refers-to-page-id"}
NUMBERS = {"page_id", "refers_to"}


def record_id(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_OID, f'page {page_id}')}>"


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, revisit: bool) -> bytes:
    """One record: an HTTP response, or a revisit with the response's head only."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if revisit else http + payload
    fields = [("WARC-Type", "revisit" if revisit else "response"), ("WARC-Record-ID", record_id(page_id)), ("WARC-Date", DATE), ("WARC-Payload-Digest", f"sha256:{digest}"), ("Content-Type", "application/http;msgtype=response")]
    if url is not None:
        fields.append(("WARC-Target-URI", BREAKS.sub(lambda m: f"%{ord(m[0]):02X}", url)))
    if page_id is not None:
        fields.append(("X-Page-Id", str(page_id)))
    if revisit:
        fields += [("WARC-Profile", PROFILE), ("WARC-Refers-To", record_id(refers_to)), ("X-Refers-To-Page-Id", str(refers_to))]
    fields.append(("Content-Length", str(len(block))))
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields).encode("utf-8", "surrogatepass") + b"\r\n" + block + b"\r\n\r\n"


def plan_revisits(pages: DataFrame, id_col: str = "page_id", url: str = "url", payload: str = "html") -> DataFrame:
    """(page_id, url, payload, digest, refers_to): refers_to is set where a smaller id holds an equal payload of SMALLEST bytes or more.

    Smallest ids are pre-aggregated by digest and only repeated digests are joined back, so a payload that a third of
    the pages share costs one row; Spark splits its side of the join. Rows that repeat the smallest id are responses
    too, a null id revisits if its group has any id.
    """
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url).alias("url"), F.coalesce(F.col(payload), F.lit("")).alias("payload"))
    rows = rows.withColumn("digest", F.sha2("payload", 256)).withColumn("large", F.octet_length("payload") >= SMALLEST)
    again = rows.where("large").groupBy("digest").agg(F.count("*").alias("n"), F.min("page_id").alias("low")).where("n > 1 and low is not null").select(F.col("digest").alias("d"), "low")
    joined = rows.join(again, (rows.digest == again.d) & rows.large, "left")
    return joined.select("page_id", "url", "payload", "digest", F.when(~F.col("page_id").eqNullSafe(F.col("low")), F.col("low")).alias("refers_to"))


def write_warc(planned: DataFrame, path: str, compress: bool = False, file_bytes: int = FILE_BYTES) -> int:
    """Write planned records below path, in files of about file_bytes; returns their number.

    Attempts write under new names; the index beside the files lists those of the attempts that counted.
    """
    fs, folder = open_fs(path)
    fs.create_dir(folder, recursive=True)
    schema = pa.schema([("path", pa.string()), ("bytes", pa.int64())])

    def write(batches):
        out, name, size, turn = None, "", 0, 0
        for b in batches:
            for page, url, payload, digest, ref in zip(*(b.column(i).to_pylist() for i in range(5)), strict=True):
                if out is None:
                    name = f"part-{TaskContext.get().partitionId():05d}-{turn:05d}-{uuid.uuid4().hex}.warc" + ".gz" * compress
                    here, top = open_fs(path)
                    out, size, turn = here.open_output_stream(f"{top}/{name}", compression=None), 0, turn + 1
                raw = record(page, url, utf8(payload), digest, ref, ref is not None)
                raw = member(raw) if compress else raw
                out.write(raw)
                size += len(raw)
                if size >= file_bytes:
                    out.close()
                    out = None
                    yield batch({"path": [name], "bytes": [size]}, schema)
        if out is not None:
            out.close()
            yield batch({"path": [name], "bytes": [size]}, schema)

    manifest = staged(planned.select("page_id", "url", "payload", "digest", "refers_to").mapInArrow(write, "path string, bytes long"), "warc-files")
    files = [[r.path, r.bytes] for r in manifest.toLocalIterator()]  # one for each file, never for each record
    with fs.open_output_stream(f"{folder}/{INDEX}") as f:
        f.write(json.dumps(files).encode())
    return len(files)


@dataclass
class Files(InputPartition):
    names: list[str]


class WarcReader(DataSourceReader):
    """Plans whole files into partitions, decides pushed filters on headers, and seeks past payloads that nobody wants."""

    def __init__(self, options: dict[str, str]):
        self.path = options["path"]
        self.payload = options.get("payload", "true").lower() == "true"
        self.verify = options.get("verify", "false").lower() == "true"
        self.target = int(options.get("partitionbytes", PARTITION_BYTES))
        self.wanted: dict[str, set] = {}

    def pushFilters(self, filters):
        for f in filters:
            column = f.attribute[0] if hasattr(f, "attribute") and len(f.attribute) == 1 else None
            if column in HEADER_OF and isinstance(f, (EqualTo, In)):
                values = {f.value} if isinstance(f, EqualTo) else set(f.value)
                self.wanted[column] = self.wanted[column] & values if column in self.wanted else values
            else:
                yield f

    def partitions(self):
        fs, top = open_fs(self.path)
        try:
            with fs.open_input_file(f"{top}/{INDEX}") as f:
                files = [(f"{top}/{n}", s) for n, s in json.loads(f.read())]
        except FileNotFoundError:
            files = [(i.path, i.size) for i in fs.get_file_info(pafs.FileSelector(top, recursive=True)) if i.is_file and re.search(r"\.warc(\.gz)?$", i.path)]
        out: list[Files] = []
        room = 0
        for name, size in sorted(files, key=lambda x: -x[1]):
            if out and size <= room:
                out[-1].names.append(name)
                room -= size
            else:
                out.append(Files([name]))
                room = self.target - size
        return out or [Files([])]

    def _passes(self, head: dict[str, str]) -> bool:
        for column, values in self.wanted.items():
            value = head.get(HEADER_OF[column])
            if column == "payload_digest" and value:
                value = value.rpartition(":")[2]
            if column in NUMBERS:
                value = int(value) if value is not None and value.lstrip("-").isdigit() else None
            if value not in values:
                return False
        return True

    def read(self, partition):
        fs, _ = open_fs(self.path)
        rows, size = [], 0
        for name in partition.names:
            for row in self._records(fs, name):
                rows.append(row)
                size += len(row[-1] or b"") + 500
                if size >= 1 << 24:
                    yield batch(dict(zip(ARROW.names, zip(*rows, strict=True), strict=True)), ARROW)
                    rows, size = [], 0
        if rows:
            yield batch(dict(zip(ARROW.names, zip(*rows, strict=True), strict=True)), ARROW)

    def _records(self, fs, name):
        yield from (self._members if name.endswith(".gz") else self._plain)(fs.open_input_file(name), name)

    def _plain(self, source, name):
        with io.BufferedReader(source, 1 << 18) as f:
            at = 0
            while line := f.readline():
                if line.strip():
                    offset, head, n = at, *_head(f, line, name)
                    length = int(head["content-length"])
                    at += n + length + 4
                    if self._passes(head):
                        yield self._row(name, offset, head, f, length, lambda n: f.seek(n, 1))
                    else:
                        f.seek(length + 4, 1)
                else:
                    at += len(line)

    def _members(self, f, name):
        """Compressed records: inflate the start of a member, then the rest of it only if its header passes; a member's skip length finds the next."""
        with f:
            at, end = 0, f.size()
            while at < end:
                raw = f.read_at(min(1 << 12, end - at), at)
                skip = _skip_length(raw)
                box, read = zlib.decompressobj(31), at + len(raw)
                text = box.decompress(raw)
                while b"\r\n\r\n" not in text and not box.eof and read < end:
                    raw = f.read_at(min(1 << 16, end - read), read)
                    read += len(raw)
                    text += box.decompress(raw)
                body = io.BytesIO(text)
                head, n = _head(body, body.readline(), name)
                passes, parts = self._passes(head), [text]
                if passes or not skip:
                    while not box.eof and read < end:
                        raw = f.read_at(min(1 << 20, end - read), read)
                        read += len(raw)
                        more = box.decompress(raw)
                        if passes:
                            parts.append(more)
                if passes:
                    body = io.BytesIO(b"".join(parts))
                    body.seek(n)
                    yield self._row(name, at, head, body, int(head["content-length"]), lambda n, body=body: body.seek(n, 1))
                at = at + skip if skip else read - len(box.unused_data)

    def _row(self, name, offset, head, f, length, seek):
        left, payload_bytes = length, None
        if head.get("content-type", "").startswith("application/http"):
            line = f.readline()
            left -= len(line)
            while (line := f.readline()).strip():
                left -= len(line)
                k, _, v = line.partition(b":")
                if k.strip().lower() == b"content-length":
                    payload_bytes = int(v)
            left -= len(line)
        body = None
        if self.payload or self.verify:
            body = f.read(left)
            seek(4)
        else:
            seek(left + 4)
        digest = head.get("warc-payload-digest", "").rpartition(":")[2] or None
        if self.verify and body is not None and head["warc-type"] == "response":
            found = hashlib.sha256(body).hexdigest()
            if found != digest:
                raise ValueError(f"{name}: the payload at byte {offset} does not match its digest")
            payload_bytes = len(body)
        number = lambda k: int(head[k]) if k in head else None
        return (name, offset, head["warc-type"], head.get("warc-record-id"), head.get("warc-target-uri"), number("x-page-id"), digest, payload_bytes, number("x-refers-to-page-id"), length, list(head.items()), body if self.payload else None)


def _head(f, line: bytes, name: str) -> tuple[dict[str, str], int]:
    """A record's fields by lower-case name, and the bytes of its header."""
    if not line.startswith(b"WARC/"):
        raise ValueError(f"{name}: no record where one should start")
    head: dict[str, str] = {}
    n, last = len(line), None
    while (line := f.readline()).strip():
        n += len(line)
        if line[:1] in b" \t" and last:
            head[last] += " " + line.decode("utf-8", "surrogatepass").strip()
            continue
        k, _, v = line.decode("utf-8", "surrogatepass").partition(":")
        last = k.strip().lower()
        head[last] = v.strip()
    return head, n + len(line)


def member(raw: bytes, level: int = 1) -> bytes:
    """A gzip member with the skip-length field of the archive format: its own size, and the record's."""
    box = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = box.compress(raw) + box.flush()
    head = struct.pack("<4sIBBH2sH", b"\x1f\x8b\x08\x04", 0, 0, 255, 12, b"sl", 8)
    return head + struct.pack("<II", len(head) + 8 + len(body) + 8, len(raw) & 0xFFFFFFFF) + body + struct.pack("<II", zlib.crc32(raw), len(raw) & 0xFFFFFFFF)


def _skip_length(raw: bytes) -> int:
    if len(raw) >= 24 and raw[3] & 4 and raw[12:16] == b"sl\x08\x00":
        return struct.unpack_from("<I", raw, 16)[0]
    return 0


class WarcSource(DataSource):
    """spark.read.format("warc").load(path); options payload, verify, partitionBytes."""

    @classmethod
    def name(cls):
        return "warc"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return WarcReader({k.lower(): v for k, v in dict(self.options).items()})


def read_warc(spark, path: str, payload: bool = True, verify: bool = False) -> DataFrame:
    """Records below path. Turns on Spark's run-time setting for filters pushed to Python sources."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(WarcSource)
    return spark.read.format("warc").option("payload", str(payload).lower()).option("verify", str(verify).lower()).load(path)


def op5_warc(spark, sf_dir: str) -> DataFrame:
    """Every page through an archive."""
    path = new_path(spark, "warc")
    write_warc(plan_revisits(spark.read.parquet(f"{sf_dir}/pages.parquet")), path, compress=True)
    out = read_warc(spark, path, payload=False, verify=True)
    return out.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "target_uri")


ORACLE = """
WITH p AS (
  SELECT page_id, url, coalesce(html, '') AS body, sha256(coalesce(html, '')) AS digest, octet_length(encode(coalesce(html, ''))) AS n FROM pages
), g AS (SELECT digest, min(page_id) AS low FROM p WHERE n >= 100 GROUP BY digest)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, p.digest AS payload_digest,
       CASE WHEN n >= 100 AND page_id <> low THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN n >= 100 AND page_id <> low THEN low END AS refers_to, url AS target_uri
FROM p LEFT JOIN g ON p.digest = g.digest
"""
