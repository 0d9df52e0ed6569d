"""WARC archives as a Spark data source, and a writer that stores equal payloads once.

``spark.read.format("kcds_warc").load(path)`` plans one partition per file, or per indexed
block of a file, pushes predicates on the record type and other headers into the reader,
parses a record's headers first and seeks past payloads nobody asked for.
"""

from __future__ import annotations

import io
import json
import posixpath
import uuid
import zlib
from dataclasses import dataclass

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, EqualTo, In, InputPartition, StringStartsWith, WriterCommitMessage
from pyspark.sql.types import StructType

from kcds.session import checkpoint_dir

FORMAT = "kcds_warc"
SCHEMA = "record_id string, record_type string, target_uri string, date string, refers_to string, payload_digest string, payload_length long, content_length long, payload binary"
#: Column and header that predicates and rows are read from.
HEADERS = {"record_id": "warc-record-id", "record_type": "warc-type", "target_uri": "warc-target-uri", "date": "warc-date", "refers_to": "warc-refers-to", "payload_digest": "warc-payload-digest"}
#: A writer starts a new indexed block after so many bytes, and a new file after so many blocks.
BLOCK_BYTES, BLOCKS_PER_FILE = 16 << 20, 16
BATCH_BYTES = 4 << 20
#: Payloads shorter than this are always stored.
REVISIT_BYTES = 100


def _open_fs(path: str) -> tuple[pafs.FileSystem, str]:
    """File system and path within it; anything Arrow knows by URI (local, HDFS, object stores)."""
    if path.startswith("file:") and not path.startswith("file://"):
        path = path[5:]
    return pafs.FileSystem.from_uri(path)


@dataclass
class _Block(InputPartition):
    file: str
    start: int
    end: int  # -1: to the end of the file


def _matches(headers: dict[str, str], wanted: list[tuple]) -> bool:
    for column, kind, value in wanted:
        have = headers.get(HEADERS[column])
        if have is None or (kind == "in" and have not in value) or (kind == "prefix" and not have.startswith(value)):
            return False
    return True


def _records(stream, start: int, end: int, wanted: list[tuple], payloads: str):
    """(headers, payload or None) of the records that start in [start, end) and match; other payloads are skipped by seeking."""
    stream.seek(start)
    while True:
        at = stream.tell()
        while (line := stream.readline()) in (b"\r\n", b"\n"):
            at += len(line)
        if not line or 0 <= end <= at:  # a record belongs to the block that it starts in
            return
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no record at byte {at}: {line[:40]!r}")
        headers: dict[str, str] = {}
        while (line := stream.readline()) not in (b"\r\n", b"\n", b""):
            name, _, value = line.decode("utf-8", "replace").partition(":")
            headers[name.strip().lower()] = value.strip()
        length = int(headers.get("content-length", 0))
        take = _matches(headers, wanted)
        kind = headers.get("warc-type")
        if take and kind != "revisit" and payloads in ("all", kind):
            block = stream.read(length)
            if headers.get("content-type", "").startswith("application/http"):
                block = block.partition(b"\r\n\r\n")[2]
            yield headers, block
        else:
            stream.seek(length, io.SEEK_CUR)
            if take:
                yield headers, None


class _Gunzip(io.RawIOBase):
    """Forward-only view of concatenated gzip members (one a record); seeking ahead inflates without keeping."""

    def __init__(self, raw, compressed: int):
        self.raw, self.left, self.z, self.rest = raw, compressed, zlib.decompressobj(31), b""

    def readable(self):
        return True

    def readinto(self, out):
        while not self.rest:
            if self.z.eof:
                tail = self.z.unused_data
                self.z = zlib.decompressobj(31)
                data = tail or self._more()
            else:
                data = self._more()
            if not data:
                return 0
            self.rest = self.z.decompress(data)
        n = min(len(out), len(self.rest))
        out[:n], self.rest = self.rest[:n], self.rest[n:]
        return n

    def _more(self) -> bytes:
        data = self.raw.read(1 << 16 if self.left < 0 else min(1 << 16, self.left))
        self.left -= len(data) if self.left >= 0 else 0
        return data


class _Forward:
    """tell, readline, read and relative seek over a forward-only stream."""

    def __init__(self, raw):
        self.b, self.at = io.BufferedReader(raw, 1 << 16), 0

    def tell(self):
        return self.at

    def readline(self):
        line = self.b.readline()
        self.at += len(line)
        return line

    def read(self, n):
        data = self.b.read(n)
        self.at += len(data)
        return data

    def seek(self, n, whence=io.SEEK_SET):
        left = n if whence == io.SEEK_CUR else n - self.at
        while left > 0 and (got := len(self.read(min(left, 1 << 16)))):
            left -= got


class WarcReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.payloads = options["path"], options.get("payload", "all")
        self.wanted: list[tuple] = []

    def pushFilters(self, filters):
        """Take equality, membership and prefix predicates on header columns; Spark keeps the others."""
        for f in filters:
            column = f.attribute[0] if len(getattr(f, "attribute", ())) == 1 else None
            if column in HEADERS and column != "payload_digest" and isinstance(f, EqualTo):
                self.wanted.append((column, "in", (f.value,)))
            elif column in HEADERS and column != "payload_digest" and isinstance(f, In):
                self.wanted.append((column, "in", tuple(f.value)))
            elif column in HEADERS and column != "payload_digest" and isinstance(f, StringStartsWith):
                self.wanted.append((column, "prefix", f.value))
            else:
                yield f

    def partitions(self):
        fs, root = _open_fs(self.path)
        infos = fs.get_file_info(pafs.FileSelector(root, recursive=True)) if fs.get_file_info(root).type == pafs.FileType.Directory else [fs.get_file_info(root)]
        names = {i.path for i in infos if i.type == pafs.FileType.File}
        blocks: list[InputPartition] = []
        for name in sorted(names):
            if posixpath.basename(name).startswith((".", "_")) or "/.staging-" in name or not name.endswith((".warc", ".warc.gz")):
                continue
            starts = [0]
            if f"{name}.idx" in names:
                with fs.open_input_stream(f"{name}.idx") as s:
                    starts = json.loads(s.read())
            blocks += [_Block(name, a, b) for a, b in zip(starts, [*starts[1:], -1])]
        return blocks or [_Block("", 0, 0)]

    def read(self, partition):
        if not partition.file:
            return
        fs, _ = _open_fs(self.path)
        start, end = partition.start, partition.end
        raw = fs.open_input_file(partition.file)
        if partition.file.endswith(".gz"):  # blocks are ranges of compressed bytes that hold whole members
            raw.seek(start)
            stream = _Forward(_Gunzip(raw, end - start if end >= 0 else -1))
            start, end = 0, -1
        else:
            stream = io.BufferedReader(raw, 1 << 16)
        rows: list[tuple] = []
        held = 0
        for h, payload in _records(stream, start, end, self.wanted, self.payloads):
            digest = h.get("warc-payload-digest")
            length = h.get("x-payload-length")
            rows.append((h.get("warc-record-id"), h.get("warc-type"), h.get("warc-target-uri"), h.get("warc-date"), h.get("warc-refers-to"), digest.removeprefix("sha256:") if digest else None, int(length) if length else None, int(h.get("content-length", 0)), payload))
            held += len(payload or b"") + 300
            if held >= BATCH_BYTES:
                yield _batch(rows)
                rows, held = [], 0
        if rows:
            yield _batch(rows)


_ARROW = pa.schema([(n, pa.binary() if t == "binary" else pa.int64() if t == "long" else pa.string()) for n, t in (c.split() for c in SCHEMA.split(", "))])


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _ARROW)], schema=_ARROW)


@dataclass
class _Written(WriterCommitMessage):
    files: list[str]


class WarcWriter(DataSourceWriter):
    """Tasks write under a staging folder; only files of successful attempts are moved into place on commit."""

    def __init__(self, options: dict):
        self.path, self.gzip = options["path"], options.get("compression") == "gzip"
        self.staging = f".staging-{uuid.uuid4().hex}"

    def write(self, iterator):
        fs, root = _open_fs(self.path)
        folder = f"{root}/{self.staging}"
        fs.create_dir(folder, recursive=True)
        written: list[str] = []
        out, starts, size = None, [], 0

        def close():
            if out is not None:
                out.close()
                with fs.open_output_stream(f"{written[-1]}.idx", compression=None) as s:
                    s.write(json.dumps(starts).encode())

        for row in iterator:
            if out is None or (size - starts[-1] >= BLOCK_BYTES and len(starts) >= BLOCKS_PER_FILE):
                close()
                written.append(f"{folder}/part-{uuid.uuid4().hex}.warc{'.gz' * self.gzip}")
                out, starts, size = fs.open_output_stream(written[-1], compression=None), [0], 0
            elif size - starts[-1] >= BLOCK_BYTES:
                starts.append(size)
            record = _record(row)
            if self.gzip:
                z = zlib.compressobj(3, zlib.DEFLATED, 31)
                record = z.compress(record) + z.flush()
            out.write(record)
            size += len(record)
        close()
        return _Written(written)

    def commit(self, messages):
        fs, root = _open_fs(self.path)
        for m in messages:
            for f in m.files if m else ():
                name = posixpath.basename(f)
                fs.move(f"{f}.idx", f"{root}/{name}.idx")
                fs.move(f, f"{root}/{name}")
        self._clear()

    def abort(self, messages):
        self._clear()

    def _clear(self):
        fs, root = _open_fs(self.path)
        if fs.get_file_info(f"{root}/{self.staging}").type == pafs.FileType.Directory:
            fs.delete_dir(f"{root}/{self.staging}")


def _line(value: str) -> str:
    return value.replace("\r", "%0D").replace("\n", "%0A")


def _record(row) -> bytes:
    """One record; a response holds an HTTP message, a revisit only headers."""
    head = [f"WARC-Type: {row.record_type}", f"WARC-Record-ID: {row.record_id}", f"WARC-Date: {row.date}", f"WARC-Payload-Digest: sha256:{row.payload_digest}", f"X-Payload-Length: {row.payload_length}"]
    if row.target_uri is not None:
        head.append(f"WARC-Target-URI: {_line(row.target_uri)}")
    if row.record_type == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {row.refers_to}"]
        block = b""
    else:
        block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n" + bytes(row.payload or b"")
        head.append("Content-Type: application/http;msgtype=response")
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(["WARC/1.1", *head]).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


class WarcSource(DataSource):
    """Options: ``path``; ``payload``: all (default), none, or the record type whose payloads are wanted; ``compression``: gzip for one member a record."""

    @classmethod
    def name(cls):
        return FORMAT

    def schema(self):
        return SCHEMA

    def reader(self, schema: StructType):
        return WarcReader(dict(self.options))

    def writer(self, schema: StructType, overwrite: bool):
        return WarcWriter(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(WarcSource)


def archive_rows(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", date: str = "1970-01-01T00:00:00Z") -> DataFrame:
    """Rows for the writer: of equal payloads of at least 100 bytes the smallest id is the response, others revisit it.

    Null payloads are empty; null ids are written as ``<urn:page:>`` and never chosen as the
    response of a group that has another id; repeated ids of the chosen response are responses too.
    """
    payload = F.coalesce(F.col(payload_col).cast("string"), F.lit("")).cast("binary")
    rows = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).cast("string").alias("target_uri"), payload.alias("payload"))
    rows = rows.withColumns({"payload_digest": F.sha2("payload", 256), "payload_length": F.octet_length("payload").cast("long")})
    firsts = (
        rows.where(F.col("payload_length") >= REVISIT_BYTES)
        .groupBy(F.col("payload_digest").alias("digest2"))
        .agg(F.min("id").alias("first"), F.count("*").alias("n"))
        .where("n > 1")
    )
    out = rows.join(firsts, F.col("payload_digest") == F.col("digest2"), "left")
    revisit = F.col("first").isNotNull() & ~F.col("id").eqNullSafe(F.col("first"))
    urn = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(c.cast("string"), F.lit("")), F.lit(">"))
    return out.select(
        urn(F.col("id")).alias("record_id"),
        F.when(revisit, "revisit").otherwise("response").alias("record_type"),
        "target_uri",
        F.lit(date).alias("date"),
        F.when(revisit, urn(F.col("first"))).alias("refers_to"),
        "payload_digest",
        "payload_length",
        F.lit(0).cast("long").alias("content_length"),
        F.when(~revisit, F.col("payload")).alias("payload"),
    )


def archive_pages(pages: DataFrame, path: str, compression: str = "none", **columns) -> None:
    """Write pages as WARC files under path (a folder that all executors share)."""
    register(pages.sparkSession)
    archive_rows(pages, **columns).write.format(FORMAT).option("compression", compression).mode("append").save(path)


def read_archive(spark: SparkSession, path: str, payload: str = "all") -> DataFrame:
    register(spark)
    return spark.read.format(FORMAT).option("payload", payload).load(path)


def op5_warc(spark, sf_dir: str) -> DataFrame:
    """Write every page, read the archives back, and report each record; digests of responses are taken from the payload as read."""
    path = f"{checkpoint_dir(spark)}/warc-{uuid.uuid4().hex}"
    archive_pages(spark.read.parquet(f"{sf_dir}/pages.parquet"), path, compression="gzip")
    page = lambda c: F.regexp_extract(c, "^<urn:page:(-?[0-9]*)>$", 1).try_cast("long")
    stored = F.col("record_type") == "response"
    return read_archive(spark, path).select(
        page(F.col("record_id")).alias("page_id"),
        F.when(stored, F.octet_length("payload").cast("long")).otherwise(F.col("payload_length")).alias("payload_bytes"),
        F.when(stored, F.sha2("payload", 256)).otherwise(F.col("payload_digest")).alias("payload_digest"),
        "record_type",
        page(F.col("refers_to")).alias("refers_to"),
    )


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html, strlen(coalesce(html, ''))::BIGINT AS n FROM pages),
f AS (SELECT *, min(page_id) OVER (PARTITION BY html) AS first FROM p)
SELECT page_id, n AS payload_bytes, sha256(html) AS payload_digest,
       CASE WHEN n >= 100 AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN n >= 100 AND page_id <> first THEN first END AS refers_to
FROM f
"""
