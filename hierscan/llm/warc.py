"""WARC archives as a PySpark Python data source, `spark.read.format("warc")` and `df.write.format("warc")`.

Reading: the driver lists the archive files and groups them into partitions by size. Filters on record_type and on header
columns are pushed into the reader, which parses a record's header first and, if the record isn't wanted or its payload
isn't, goes on to the next one without decoding the payload: by a seek in plain files, by inflating into nothing in
compressed ones.

Writing: each task writes one file per FILE_BYTES under a name that the reader never takes; the commit renames the files
of the tasks that counted, so the files of retries, speculative tasks and lost executors are never read. A task that
fails by itself takes its files away. A file begins with a warcinfo record. With gzip, each record is a member of its own.

Header names are taken in any case. A file that ends within a record or a gzip member is an error.

Load anew for each query (`archives`): Spark 4.1 keeps the filters that one query pushed with the loaded frame, and a later
query of the same frame that pushes none would miss the other records.
"""

from __future__ import annotations

import base64
import hashlib
import io
import re
import uuid
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, Filter, In, InputPartition, IsNotNull, StringStartsWith, WriterCommitMessage
from pyspark.sql.types import StructType

from hierscan.llm.common import dealt_join, settle, table

#: Fixed values of the format.
VERSION, CRLF = b"WARC/1.1", b"\r\n"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
NAMESPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")
PAGE, REFERS_TO_PAGE = "X-Page-ID", "X-Refers-To-Page"
FILE_BYTES, PARTITION_BYTES = 256 << 20, 64 << 20
#: Rows and payload bytes after which the reader hands on a batch.
BATCH_ROWS, BATCH_BYTES = 512, 16 << 20
#: At most so many groups of equal payloads are broadcast; more are joined by shuffle, the pages of a common payload dealt over several tasks.
BROADCAST_GROUPS = 200_000

WRITTEN = "page_id long, url string, payload binary, record_type string, payload_digest string, refers_to long"
READ = "record_type string, record_id string, target_uri string, warc_date string, payload_digest string, refers_to string, content_length long, headers map<string,string>, payload_bytes long, payload_ok boolean, payload binary"
#: The spelling in which header names are handed on; others stay as they stand.
SPELLED = {n.lower(): n for n in ("WARC-Type", "WARC-Record-ID", "WARC-Date", "WARC-Target-URI", "WARC-Payload-Digest", "WARC-Block-Digest", "WARC-Refers-To", "WARC-Profile", "Content-Type", "Content-Length", PAGE, REFERS_TO_PAGE)}
#: Columns on which filters are pushed down, and the headers that they come from.
HEADER_OF = {"record_type": "WARC-Type", "record_id": "WARC-Record-ID", "target_uri": "WARC-Target-URI", "warc_date": "WARC-Date", "refers_to": "WARC-Refers-To"}


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(page_id: int | None, *else_: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(NAMESPACE, f'page:{page_id}' if page_id is not None else chr(0).join(('row', *else_)))}>"


def header_safe(value: str) -> str:
    """A value that fits on a header line: control characters and spaces are percent-encoded."""
    return re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", value)


def page_record(page_id: int | None, url: str | None, payload: bytes, kind: str, digest: str, refers_to: int | None, date: str) -> bytes:
    """A response or revisit record; the block of a revisit has the response's HTTP header without its payload."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http + payload if kind == "response" else http
    own = record_id(page_id, url or "", digest)
    lines = [f"WARC-Type: {kind}", f"WARC-Record-ID: {own}", f"WARC-Date: {date}", f"WARC-Target-URI: {header_safe(url) if url else 'urn:x-no-url:' + own[1:-1]}", f"WARC-Payload-Digest: sha1:{digest}"]
    if page_id is not None:
        lines.append(f"{PAGE}: {page_id}")
    if kind == "revisit":
        lines += [f"WARC-Profile: {REVISIT_PROFILE}", f"WARC-Refers-To: {record_id(refers_to)}", f"{REFERS_TO_PAGE}: {refers_to}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return VERSION + CRLF + "\r\n".join(lines).encode() + CRLF + CRLF + block + CRLF + CRLF


def info_record(date: str, name: str) -> bytes:
    block = b"software: hierscan\r\nformat: WARC File Format 1.1\r\n"
    head = f"WARC-Type: warcinfo\r\nWARC-Record-ID: <urn:uuid:{uuid.uuid5(NAMESPACE, name)}>\r\nWARC-Date: {date}\r\nContent-Type: application/warc-fields\r\nContent-Length: {len(block)}"
    return VERSION + CRLF + head.encode() + CRLF + CRLF + block + CRLF + CRLF


class Inflated(io.RawIOBase):
    """A stream of gzip members, one after the other, inflated piece by piece."""

    def __init__(self, raw) -> None:
        self.raw, self.rest, self.inflate, self.ready, self.within = raw, b"", zlib.decompressobj(31), b"", False

    def readable(self) -> bool:
        return True

    def readinto(self, into) -> int:
        while not self.ready:
            if self.inflate.eof:
                self.rest, self.inflate, self.within = self.inflate.unused_data or self.rest, zlib.decompressobj(31), False
            if not self.rest and not (got := self.raw.read(1 << 18)):
                if self.within:
                    raise ValueError("the file ends within a gzip member")
                return 0
            elif not self.rest:
                self.rest = got
            self.within = True
            self.ready = self.inflate.decompress(self.rest, 1 << 20)
            self.rest = self.inflate.unconsumed_tail if not self.inflate.eof else self.inflate.unused_data
        n = min(len(into), len(self.ready))
        into[:n], self.ready = self.ready[:n], self.ready[n:]
        return n


class Records:
    """Headers of an archive file in turn; the payload of the current record is read or skipped, as its user likes."""

    def __init__(self, raw, gz: bool) -> None:
        self.seekable, self.size = not gz, None if gz else raw.size()
        self.stream = io.BufferedReader(Inflated(raw) if gz else raw, 1 << 18)
        self.left = 0

    def __iter__(self) -> Iterator[dict[str, str]]:
        while True:
            self.skip()
            line = self.stream.readline()
            while line in (b"\r\n", b"\n"):
                line = self.stream.readline()
            if not line:
                return
            if not line.startswith(b"WARC/"):
                raise ValueError(f"not a WARC record: {line[:40]!r}")
            headers: dict[str, str] = {}
            last = None
            while (line := self.stream.readline().rstrip(b"\r\n")) != b"":
                text = line.decode("utf-8", "replace")
                if text[0] in " \t" and last:
                    headers[last] += " " + text.strip()
                else:
                    last, _, value = text.partition(":")
                    last = SPELLED.get(last.strip().lower(), last)
                    headers[last] = value.strip()
            self.left = int(headers.get("Content-Length", 0))
            yield headers

    def skip(self) -> None:
        if self.left and self.seekable and self.stream.seek(self.left, io.SEEK_CUR) > self.size:
            raise ValueError("the file ends within a record")
        while self.left and not self.seekable:
            got = len(self.stream.read(min(self.left, 1 << 20)))
            if not got:
                raise ValueError("the file ends within a record")
            self.left -= got
        self.left = 0

    def http_header(self) -> tuple[int | None, int]:
        """Content-Length of the HTTP header that begins the block, and the bytes of the block after it."""
        length = None
        while self.left:
            line = self.stream.readline()
            self.left -= len(line)
            if line in (b"\r\n", b"\n", b""):
                break
            name, _, value = line.partition(b":")
            if name.strip().lower() == b"content-length":
                length = int(value)
        return length, self.left

    def payload(self) -> bytes:
        data = self.stream.read(self.left)
        if len(data) < self.left:
            raise ValueError("the file ends within a record")
        self.left = 0
        return data


@dataclass
class FileGroup(InputPartition):
    files: tuple[str, ...]


@dataclass
class Written(WriterCommitMessage):
    files: tuple[tuple[str, str], ...]


class WarcReader(DataSourceReader):
    def __init__(self, options: dict[str, str]) -> None:
        self.path, self.payload = options["path"], options.get("payload", "keep")
        if self.payload not in ("keep", "verify", "skip"):
            raise ValueError("payload: keep, verify or skip")
        self.bytes = int(options.get("partitionBytes", PARTITION_BYTES))
        self.wanted: list[tuple[str, str, object]] = []

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        for f in filters:
            name = HEADER_OF.get(f.attribute[0]) if hasattr(f, "attribute") and len(f.attribute) == 1 else None
            if name is None and hasattr(f, "attribute") and len(f.attribute) == 2 and f.attribute[0] == "headers":
                name = f.attribute[1]
            if name and isinstance(f, EqualTo) and isinstance(f.value, str):
                self.wanted.append((name, "in", (f.value,)))
            elif name and isinstance(f, In) and all(isinstance(x, str) for x in f.value):
                self.wanted.append((name, "in", tuple(f.value)))
            elif name and isinstance(f, StringStartsWith):
                self.wanted.append((name, "starts", f.value))
            elif name and isinstance(f, IsNotNull):
                self.wanted.append((name, "has", None))
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        where, path = pyarrow.fs.FileSystem.from_uri(self.path)
        info = where.get_file_info(path)
        found = [info] if info.type == pyarrow.fs.FileType.File else where.get_file_info(pyarrow.fs.FileSelector(path, recursive=True))
        groups, size = [[]], 0
        root = len(info.path) if info.type == pyarrow.fs.FileType.Directory else 0
        hidden = lambda f: any(x.startswith(("_", ".")) for x in f.path[root:].split("/") if x) if root else False
        for f in sorted((f for f in found if f.type == pyarrow.fs.FileType.File and re.search(r"\.warc(\.gz)?$", f.base_name) and not hidden(f)), key=lambda f: f.path):
            if groups[-1] and size + f.size > self.bytes:
                groups.append([])
                size = 0
            groups[-1].append(f.path)
            size += f.size
        return [FileGroup(tuple(g)) for g in groups]

    def matches(self, headers: dict[str, str]) -> bool:
        return all((x := headers.get(name)) is not None and (how == "has" or how == "in" and x in value or how == "starts" and x.startswith(value)) for name, how, value in self.wanted)

    def read(self, partition: FileGroup) -> Iterator[pa.RecordBatch]:
        import pyarrow.fs

        where, _ = pyarrow.fs.FileSystem.from_uri(self.path)
        rows, size = [], 0
        for file in partition.files:
            with where.open_input_file(file) as raw:
                records = Records(raw, file.endswith(".gz"))
                for headers in records:
                    if not self.matches(headers):
                        continue
                    rows.append(self.row(headers, records))
                    size += len(rows[-1][-1] or b"")
                    if len(rows) >= BATCH_ROWS or size >= BATCH_BYTES:
                        yield batch_of(rows)
                        rows, size = [], 0
        if rows:
            yield batch_of(rows)

    def row(self, headers: dict[str, str], records: Records) -> tuple:
        kind, digest = headers.get("WARC-Type"), headers.get("WARC-Payload-Digest", "").removeprefix("sha1:") or None
        length, ok, payload, block = None, None, None, records.left
        http = headers.get("Content-Type", "").startswith("application/http")
        if http:
            length, left = records.http_header()
            if kind != "revisit":
                length = left
        else:
            length = block
        if self.payload != "skip" and kind != "revisit":
            payload = records.payload()
            if self.payload == "verify":
                found = base32_sha1(payload)
                ok, digest, payload = digest in (None, found), found, None
        return kind, headers.get("WARC-Record-ID"), headers.get("WARC-Target-URI"), headers.get("WARC-Date"), digest, headers.get("WARC-Refers-To"), block, list(headers.items()), length, ok, payload


def batch_of(rows: list[tuple]) -> pa.RecordBatch:
    s, n = pa.string(), pa.int64()
    types = (s, s, s, s, s, s, n, pa.map_(s, s), n, pa.bool_(), pa.binary())
    names = [x.split()[0] for x in READ.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), types)], names=names)


class WarcWriter(DataSourceArrowWriter):
    def __init__(self, options: dict[str, str], overwrite: bool) -> None:
        self.path, self.gz = options["path"], options.get("compression", "gzip") == "gzip"
        self.level, self.date = int(options.get("level", 1)), options.get("date", "1970-01-01T00:00:00Z")
        self.bytes, self.overwrite = int(options.get("fileBytes", FILE_BYTES)), overwrite

    def write(self, iterator: Iterator[pa.RecordBatch]) -> Written:
        import pyarrow.fs

        where, path = pyarrow.fs.FileSystem.from_uri(self.path)
        where.create_dir(path, recursive=True)
        files: list[tuple[str, str]] = []
        out, size = None, 0
        try:
            for batch in iterator:
                at = {n: batch.schema.get_field_index(n) for n in batch.schema.names}
                for k in range(0, batch.num_rows, 256):
                    part = batch.slice(k, 256)
                    columns = [part.column(at[x.split()[0]]).to_pylist() for x in WRITTEN.split(", ")]
                    for page_id, url, payload, kind, digest, refers_to in zip(*columns):
                        if out is None or size >= self.bytes:
                            if out is not None:
                                out.close()
                            name = f"part-{uuid.uuid4().hex}.warc" + ".gz" * self.gz
                            files.append((f"{path}/_{name}.unfinished", f"{path}/{name}"))
                            out, size = where.open_output_stream(files[-1][0], compression=None), 0
                            size += out.write(self.packed(info_record(self.date, name)))
                        payload = payload or b""
                        size += out.write(self.packed(page_record(page_id, url, payload, kind, digest or base32_sha1(payload), refers_to, self.date))) or 0
            if out is not None:
                out.close()
        except BaseException:
            if out is not None:
                out.close()
            self.take_away(files)
            raise
        return Written(tuple(files))

    def take_away(self, files: Iterable[tuple[str, str]]) -> None:
        import pyarrow.fs

        where, _ = pyarrow.fs.FileSystem.from_uri(self.path)
        for a, _ in files:
            if where.get_file_info(a).type == pyarrow.fs.FileType.File:
                where.delete_file(a)

    def packed(self, record: bytes) -> bytes:
        if not self.gz:
            return record
        c = zlib.compressobj(self.level, zlib.DEFLATED, 31)
        return c.compress(record) + c.flush()

    def commit(self, messages: list[WriterCommitMessage | None]) -> None:
        where, path = pyarrow.fs.FileSystem.from_uri(self.path)
        new = [f for m in messages if m for f in m.files]
        if self.overwrite and where.get_file_info(path).type == pyarrow.fs.FileType.Directory:
            keep = {a for a, _ in new}
            for f in where.get_file_info(pyarrow.fs.FileSelector(path)):
                if f.path not in keep and re.search(r"\.warc(\.gz)?$", f.base_name):
                    where.delete_file(f.path)
        for a, b in new:
            where.move(a, b)

    def abort(self, messages: list[WriterCommitMessage | None]) -> None:
        for m in messages:
            self.take_away(m.files if m else ())


class WarcSource(DataSource):
    """Options. path; reading: payload (keep; verify: recompute its digest but don't hand it on; skip), partitionBytes; writing: compression (gzip, none), level, date, fileBytes."""

    @classmethod
    def name(cls) -> str:
        return "warc"

    def schema(self) -> str:
        return READ

    def reader(self, schema: StructType) -> WarcReader:
        return WarcReader(dict(self.options))

    def writer(self, schema: StructType, overwrite: bool) -> WarcWriter:
        if missing := {x.split()[0] for x in WRITTEN.split(", ")} - set(schema.names):
            raise ValueError(f"columns missing: {sorted(missing)}")
        return WarcWriter(dict(self.options), overwrite)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(WarcSource)


def archives(spark: SparkSession, path: str, **options: str) -> DataFrame:
    """The records of the archives under a path, freshly loaded."""
    return spark.read.format("warc").options(**options).load(path)


def records_of_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", least_bytes: int = 0) -> DataFrame:
    """What the writer takes, a row per page. Of equal payloads of at least least_bytes, those with the smallest id are responses and the others revisit it.

    A null payload is an empty one. A page without an id never has others refer to it, and is a revisit only if a page
    with an id has its payload. Rows that repeat the smallest id are all responses.
    """
    payload = F.coalesce(F.col(payload_col).cast("string").cast("binary"), F.lit(b""))
    own = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), payload.alias("payload")).withColumn("hex", F.sha1("payload"))
    digests = own.where(F.length("payload") >= least_bytes).select("page_id", "hex")
    groups = settle(digests.groupBy("hex").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("hex", "first", "n"))
    sizes = groups.agg(F.count("*"), F.coalesce(F.sum("n"), F.lit(0))).first()
    if sizes[0] <= BROADCAST_GROUPS:
        found = own.join(F.broadcast(groups.drop("n")), "hex", "left")
    else:
        found = dealt_join(own, groups, "hex", "n", F.xxhash64("page_id", "url"), sizes[1])
    revisits = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    return found.select(
        "page_id", "url", "payload",
        F.when(revisits, "revisit").otherwise("response").alias("record_type"), F.lit(None).cast("string").alias("payload_digest"), F.when(revisits, F.col("first")).alias("refers_to"),
    )


def op2_warc_archive(spark, sf_dir):
    register(spark)
    records = records_of_pages(table(spark, sf_dir, "pages"))
    path = f"{spark.sparkContext.getCheckpointDir()}/warc-{uuid.uuid4().hex}"
    records.write.format("warc").mode("append").option("path", path).save()
    read = archives(spark, path, payload="verify").where(F.col("record_type").isin("response", "revisit"))
    return read.select(
        F.col("headers")[PAGE].cast("long").alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.col("headers")[REFERS_TO_PAGE].cast("long").alias("refers_to"), "payload_ok"
    )


_PAIRS = ", ".join(f"substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + CAST((v >> {s}) & 31 AS INT), 1)" for s in (15, 10, 5, 0))
OP2_SQL = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS html, row_number() OVER () AS r FROM pages),
     g AS (SELECT r, i, ('0x' || substr(sha1(html), 1 + 5 * i, 5))::BIGINT AS v FROM p, range(8) AS x(i)),
     d AS (SELECT r, string_agg(concat({_PAIRS}), '' ORDER BY i) AS payload_digest FROM g GROUP BY r),
     f AS (SELECT html, min(page_id) AS first FROM p GROUP BY html)
SELECT page_id, CAST(strlen(html) AS BIGINT) AS payload_bytes, payload_digest,
       CASE WHEN first IS NULL OR page_id IS NOT DISTINCT FROM first THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN first IS NULL OR page_id IS NOT DISTINCT FROM first THEN NULL ELSE first END AS refers_to,
       CASE WHEN first IS NULL OR page_id IS NOT DISTINCT FROM first THEN true END AS payload_ok
FROM p JOIN d USING (r) JOIN f USING (html)
"""
