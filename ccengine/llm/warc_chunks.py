"""WARC archives written from a table and read back as a table of chunks.

Writing: one gzip member a record, one archive a task and half GiB, through the file system
that the shared folder's URI names; a task's file counts only if its manifest row was
committed, so lost and repeated attempts leave nothing behind that is read. Reading: an
archive is a stream; payloads come out as rows (record, chunk number) of bounded size, each
with the SHA-1 of the payload up to its end, so no task ever holds a large record whole.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.scratch import new_path, stage

CHUNK, ROTATE, READ, READERS = 1 << 20, 1 << 29, 1 << 18, 20_000
HEAD = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n"


def record_parts(page: int | None, url: str | None, payload: bytes, digest: str, refers: int | None, revisit: bool) -> Iterator[bytes]:
    """The bytes of one record, the payload in slices."""
    http = HEAD % len(payload)
    size = len(http) + (0 if revisit else len(payload))
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <urn:page:{page}>", "WARC-Date: 2024-01-01T00:00:00Z", "WARC-Target-URI: " + " ".join((url or "").split()), f"WARC-Payload-Digest: sha1:{digest}"]
    if revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers}>"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {size}"]
    yield "\r\n".join(head).encode() + b"\r\n\r\n" + http
    if not revisit:
        for at in range(0, len(payload), CHUNK):
            yield payload[at : at + CHUNK]
    yield b"\r\n\r\n"


#: Hadoop's names for stores that pyarrow knows by another; the rest of its schemes are the same.
SCHEMES = {"s3a": "s3", "s3n": "s3", "wasb": "abfs", "wasbs": "abfss"}
KNOWN = {"file", "hdfs", "viewfs", "s3", "gs", "gcs", "abfs", "abfss"}


def open_store(folder: str):
    """(file system, path in it) of a folder's URI, as workers open it. Stores that pyarrow can't reach are an error that says so."""
    from pyarrow import fs

    scheme, colon, rest = folder.partition(":")
    scheme = SCHEMES.get(scheme.lower(), scheme.lower())
    if not colon or scheme not in KNOWN:
        raise ValueError(f"archives can't be written to {folder}: give a folder= with one of the schemes {sorted(KNOWN | set(SCHEMES))}")
    return fs.FileSystem.from_uri(f"{scheme}:{rest}")


def _writer(folder: str):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, where = open_store(folder)
        store.create_dir(where, recursive=True)
        sink, done = None, []
        for b in batches:
            page, url, payload, digest, refers, revisit = (b.column(i) for i in range(6))
            for i in range(b.num_rows):
                if sink is None:
                    name = f"{where}/{uuid.uuid4().hex}.warc.gz"
                    sink, records = store.open_output_stream(name, compression=None), 0
                z = zlib.compressobj(4, zlib.DEFLATED, 31)
                for piece in record_parts(page[i].as_py(), url[i].as_py(), payload[i].as_py(), base64.b32encode(bytes.fromhex(digest[i].as_py())).decode(), refers[i].as_py(), revisit[i].as_py()):
                    sink.write(z.compress(piece))
                sink.write(z.flush())
                size, records = sink.tell(), records + 1
                if size >= ROTATE:
                    sink.close()
                    done.append((name, records, size))
                    sink = None
        if sink is not None:
            sink.close()
            done.append((name, records, size))
        if done:
            yield pa.RecordBatch.from_pydict(dict(zip(("path", "records", "bytes"), map(list, zip(*done, strict=True)), strict=True)))

    return write


def write_archives(pages: DataFrame, id_col: str = "page_id", url: str = "url", payload: str = "html", min_revisit: int = 0, folder: str | None = None) -> DataFrame:
    """Manifest (path, records, bytes, folder) of the archives that hold every row of pages.

    Of rows with equal payloads of at least min_revisit bytes the one with the smallest id is
    a response, the others are revisits of it (rows that share the smallest id are all
    responses); smaller ones are responses. Null payloads are empty; null ids come last.
    """
    spark = pages.sparkSession
    folder = folder or new_path(spark, "warc")
    body = F.coalesce(F.col(payload), F.lit("")).cast("binary")
    rows = pages.select(F.col(id_col).cast("long").alias("page"), F.col(url).cast("string").alias("url"), body.alias("body")).withColumn("sha1", F.sha1("body"))
    first = stage(rows.groupBy("sha1").agg(F.min("page").alias("first")), "first")
    joined = rows.join(first, "sha1")
    revisit = (F.octet_length("body") >= min_revisit) & ~F.col("page").eqNullSafe(F.col("first"))
    plan = joined.select("page", "url", "body", "sha1", "first", revisit.alias("revisit"))
    return stage(plan.mapInArrow(_writer(folder), "path string, records long, bytes long").withColumn("folder", F.lit(folder)), "manifest")


class Members:
    """Bytes of a file of gzip members, read in bounded steps."""

    def __init__(self, source) -> None:
        self.source, self.buffer, self.z = source, bytearray(), zlib.decompressobj(31)

    def _more(self) -> bool:
        raw = self.z.unconsumed_tail or self.z.unused_data
        if self.z.eof:
            self.z = zlib.decompressobj(31)
        raw = raw or self.source.read(READ)
        got = self.z.decompress(raw, READ)  # without input, what is still held back
        self.buffer += got
        return bool(raw or got)

    def line(self) -> bytes | None:
        """The next line without its end; None at the end of the file."""
        while (at := self.buffer.find(b"\r\n")) < 0:
            if not self._more():
                return None
        out = bytes(self.buffer[:at])
        del self.buffer[: at + 2]
        return out

    def take(self, n: int) -> bytes:
        """Exactly n bytes."""
        while len(self.buffer) < n:
            if not self._more():
                raise EOFError("a record ends early")
        out = bytes(self.buffer[:n])
        del self.buffer[:n]
        return out


CHUNK_SCHEMA = "page_id long, record_type string, refers_to long, chunk_no int, data binary, payload_offset long, sha1_so_far string, header_digest string, last boolean"


def records(m: Members, chunk: int) -> Iterator[tuple]:
    """Chunk rows of a stream of records, in order."""
    page = lambda s: None if s is None or s == "null" or s == "None" else int(s)
    while (line := m.line()) is not None:
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no record starts with {line[:40]!r}")
        head = {}
        while line := m.line():
            k, _, v = line.decode().partition(": ")
            head[k.lower()] = v
        left, length = int(head["content-length"]), 0
        while True:
            line = m.line()
            left -= len(line) + 2
            if not line:
                break
        ident = lambda k: page(head[k][10:-1]) if k in head else None
        own, ref, kind, digest, no = ident("warc-record-id"), ident("warc-refers-to"), head["warc-type"], head["warc-payload-digest"].removeprefix("sha1:"), 0
        sha = hashlib.sha1()
        while True:
            data = m.take(min(chunk, left))
            left -= len(data)
            sha.update(data)
            so_far = base64.b32encode(sha.digest()).decode()
            if not left and kind == "response" and so_far != digest:
                raise ValueError(f"record {own} has digest {so_far}, its header {digest}")
            yield own, kind, ref, no, data, length, so_far, digest, not left
            length, no = length + len(data), no + 1
            if not left:
                break
        m.take(4)


def read_chunks(manifest: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """The chunk table of the archives of a manifest; batches hold some 8 MiB of payload at most, or one chunk.

    Archives are dealt over as many tasks as there are of them (READERS at most), a number that adaptive
    execution does not lower.
    """

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in CHUNK_SCHEMA.split(", ")]
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int32(), pa.binary(), pa.int64(), pa.string(), pa.string(), pa.bool_()]
        pack = lambda rows: pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
        for b in batches:
            for path, folder in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                store, _ = open_store(folder)
                with store.open_input_stream(path, compression=None) as source:
                    rows, size = [], 0
                    for r in records(Members(source), chunk):
                        rows.append(r)
                        size += len(r[4])
                        if size > 8 << 20 or len(rows) >= 2000:
                            yield pack(rows)
                            rows, size = [], 0
                    if rows:
                        yield pack(rows)

    archives = manifest.count()  # a row an archive of up to ROTATE bytes
    return manifest.select("path", "folder").repartitionByRange(max(1, min(archives, READERS)), "path").mapInArrow(read, CHUNK_SCHEMA)


def read_records(manifest: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """One row a record: page_id, payload_bytes, payload_digest, record_type, refers_to.

    A revisit has the size of the response it refers to; every digest but a revisit's is
    that of the bytes read.
    """
    ends = read_chunks(manifest, chunk).where("last").select("page_id", "record_type", "refers_to", F.col("header_digest").alias("digest"), (F.col("payload_offset") + F.octet_length("data")).alias("n"))
    ends = stage(ends, "records")
    size = ends.where("record_type = 'response'").groupBy(F.col("page_id").alias("p"), "digest").agg(F.max("n").alias("full"))
    size = stage(size, "sizes")
    target = F.when(F.col("record_type") == "revisit", F.col("refers_to")).otherwise(F.col("page_id"))
    e = ends.withColumn("p", target)
    j = e.join(size, e["p"].eqNullSafe(size["p"]) & (e["digest"] == size["digest"]))
    return j.select("page_id", F.col("full").alias("payload_bytes"), e["digest"].alias("payload_digest"), "record_type", "refers_to")


def query(spark, d: str) -> DataFrame:
    """Every page's record as read back from its archive."""
    return read_records(write_archives(spark.read.parquet(f"{d}/pages.parquet").select("page_id", "url", "html")))
