"""WARC archives of pages, written and read back as chunked record tables.

Payloads leave and enter archives as chunk rows: a record's identifier, the chunk's number and at most CHUNK bytes, with the
digest and length of everything up to it. The writer takes a record's chunk rows one after the other, the reader gives them
back the same way, so both hold a chunk of a payload at a time, however long it is; only Spark's own row of the source table
holds a whole one. Each task writes gzip-compressed archives (a member for each record) under a name of its own and reports
them; only reported files are read, so what a lost or repeated attempt leaves behind is never seen.

Of the pages with equal payloads (SHA-256, SHA-1 and length) the one with the largest id is the response, the others
revisit it. Defined cases: a null payload is empty, and empty payloads are equal payloads like any others; repeated
rows of the responding page_id are responses all; pages with null page_id revisit a non-null one, or are responses if there
is none; null urls leave the target header out; line breaks in urls are percent-encoded; an empty table gives an empty result.
Records are told apart by archive and number, so page ids that repeat or are null don't mix.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlab.llm.common import begin, durable, fresh_path, partitions
from pairlab.session import ship_package

CHUNK = 64 << 10
BATCH = 4 << 20  # bytes of chunk rows that leave a reading task at once
ROLL = 1 << 30  # bytes after which a task begins another file
DATE = "2024-01-01T00:00:00Z"


def classify(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, html, sha1, n_bytes, record_type, refers_to."""
    html = F.encode(F.coalesce(F.col(html_col).cast("string"), F.lit("")), "utf-8")
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), html.alias("html"))
    rows = rows.withColumns({"sha1": F.sha1("html"), "sha256": F.sha2("html", 256), "n_bytes": F.octet_length("html").cast("long")})
    same = ["sha256", "sha1", "n_bytes"]  # SHA-1 alone can be made to collide
    winners = durable(rows.groupBy(*same).agg(F.max("page_id").alias("winner")), "winners")
    own = F.col("winner").isNull() | F.coalesce(F.col("page_id") == F.col("winner"), F.lit(False))
    return rows.join(winners, same).select(
        "page_id", "url", "html", "sha1", "n_bytes", F.when(own, "response").otherwise("revisit").alias("record_type"), F.when(~own, F.col("winner")).alias("refers_to")
    )


def record_head(page_id, url, sha1_hex: str, n_bytes: int, kind: str, refers_to) -> bytes:
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {n_bytes}\r\n\r\n"
    name = lambda i: f"<urn:page:{'null' if i is None else i}>"
    lines = ["WARC/1.0", f"WARC-Type: {kind}", f"WARC-Record-ID: {name(page_id)}", f"WARC-Date: {DATE}"]
    if url is not None:
        lines.append("WARC-Target-URI: " + url.replace("\r", "%0D").replace("\n", "%0A"))
    lines.append("WARC-Payload-Digest: sha1:" + base64.b32encode(bytes.fromhex(sha1_hex)).decode())
    if kind == "revisit":
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.0/revisit/identical-payload-digest", f"WARC-Refers-To: {name(refers_to)}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(http) + (n_bytes if kind == 'response' else 0)}"]
    return ("\r\n".join(lines) + "\r\n\r\n" + http).encode()


def chunk_rows(records: DataFrame) -> DataFrame:
    """The records of ``classify`` as chunk rows, a record's in a row: chunk_no from 0, chunk null for a revisit."""
    n = F.greatest(F.lit(1), F.ceil(F.col("n_bytes") / CHUNK)).cast("int")
    parts = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.substring(F.col("html"), i * CHUNK + 1, F.lit(CHUNK)))
    parts = F.when(F.col("record_type") == "response", parts).otherwise(F.array(F.lit(None).cast("binary")))
    return records.select("page_id", "url", "sha1", "n_bytes", "record_type", "refers_to", F.posexplode(parts).alias("chunk_no", "chunk"))


class Archive:
    """Gzip members, one for each record, in files of about ROLL bytes."""

    def __init__(self, folder: str):
        from pyarrow import fs

        self.store, self.root = fs.FileSystem.from_uri(folder)
        self.scheme = folder[: folder.index("://") + 3] if "://" in folder else ""
        self.store.create_dir(self.root, recursive=True)
        self.out, self.done = None, []

    def begin(self, head: bytes) -> None:
        if self.out is None:
            self.name, self.records, self.size = f"{self.root}/{uuid.uuid4().hex}.warc.gz", 0, 0
            self.out = self.store.open_output_stream(self.name, compression=None)
        self.member = zlib.compressobj(6, zlib.DEFLATED, 31)
        self.add(head)

    def add(self, data) -> None:
        self.size += self.out.write(self.member.compress(data))

    def end(self) -> None:
        self.add(b"\r\n\r\n")
        self.size += self.out.write(self.member.flush())
        self.records += 1
        if self.size >= ROLL:
            self.close()

    def close(self) -> None:
        if self.out is not None:
            self.out.close()
            self.done.append((self.scheme + self.name, self.records, self.size))
            self.out = None


def write_chunks(rows: Iterator[tuple], archive: Archive) -> None:
    """Writes chunk rows (page_id, url, sha1, n_bytes, record_type, refers_to, chunk_no, chunk), a chunk of a record at a time."""
    running, n, due = None, 0, None

    def finish() -> None:
        if due is not None:
            if due[0] == "response" and (running.hexdigest(), n) != due[1:]:
                raise ValueError("a record's chunks and its digest differ")
            archive.end()

    for page_id, url, sha1, n_bytes, kind, refers_to, no, chunk in rows:
        if no == 0:
            finish()
            running, n, due = hashlib.sha1(), 0, (kind, sha1, n_bytes)
            archive.begin(record_head(page_id, url, sha1, n_bytes, kind, refers_to))
        if chunk is not None:
            running.update(chunk)
            n += len(chunk)
            archive.add(chunk)
    finish()


def write_archives(records: DataFrame, folder: str) -> DataFrame:
    """Writes the records of ``classify``; path, records, bytes for each archive written."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("warc")

        def rows() -> Iterator[tuple]:
            for b in batches:
                small = zip(*(c.to_pylist() for c in b.columns[:7]))
                for row, chunk in zip(small, b.column(7)):
                    yield *row, memoryview(chunk.as_buffer()) if chunk.is_valid else None

        archive = Archive(folder)
        try:
            write_chunks(rows(), archive)
        finally:
            archive.close()
        if archive.done:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*archive.done), (pa.string(), pa.int64(), pa.int64()))], names=["path", "records", "bytes"])

    return durable(chunk_rows(records).mapInArrow(run, "path string, records long, bytes long"), "manifest")


class Members:
    """Buffered reading of concatenated gzip members, never more than a chunk ahead."""

    def __init__(self, stream):
        self.stream, self.raw, self.buffer, self.inflate = stream, b"", b"", zlib.decompressobj(31)

    def _more(self) -> bool:
        while True:
            if not self.raw:
                self.raw = self.stream.read(CHUNK)
                if not self.raw:
                    return False
            if self.inflate.eof:
                self.inflate = zlib.decompressobj(31)
            got = self.inflate.decompress(self.raw, CHUNK)
            self.raw = self.inflate.unused_data if self.inflate.eof else self.inflate.unconsumed_tail
            if got:
                self.buffer += got
                return True

    def line(self) -> bytes:
        while (at := self.buffer.find(b"\r\n")) < 0:
            if not self._more():
                if self.buffer:
                    raise ValueError("archive ends within a header")
                return b""
        out, self.buffer = self.buffer[:at], self.buffer[at + 2 :]
        return out

    def ended(self) -> bool:
        return not self.buffer and not self._more()

    def take(self, n: int) -> Iterator[bytes]:
        while n:
            if not self.buffer and not self._more():
                raise ValueError("archive ends within a record")
            part, self.buffer = self.buffer[:n], self.buffer[n:]
            n -= len(part)
            yield part


def read_records(stream) -> Iterator[tuple[dict[str, str], dict[str, str], Iterator[bytes]]]:
    """(record headers, HTTP headers, payload parts) of each record; the parts are to be read before the next record."""
    source = Members(stream)
    while not source.ended():
        if source.line() != b"WARC/1.0":
            raise ValueError("not a WARC record")
        head: dict[str, str] = {}
        while line := source.line():
            k, _, v = line.decode().partition(": ")
            head[k] = v
        http, used = {}, 0
        while True:
            line = source.line()
            used += len(line) + 2
            if not line:
                break
            k, _, v = line.decode().partition(": ")
            http[k] = v
        yield head, http, source.take(int(head["Content-Length"]) - used)
        if b"".join(source.take(4)) != b"\r\n\r\n":
            raise ValueError("a record is longer than it says")


CHUNKS = pa.schema(
    [
        ("archive", pa.string()), ("record_no", pa.int64()), ("page_id", pa.int64()), ("chunk_no", pa.int32()), ("last", pa.bool_()), ("record_type", pa.string()), ("refers_to", pa.int64()),
        ("bytes_so_far", pa.int64()), ("digest_so_far", pa.string()), ("chunk", pa.binary()),
    ]
)
CHUNKS_DDL = "archive string, record_no long, page_id long, chunk_no int, last boolean, record_type string, refers_to long, bytes_so_far long, digest_so_far string, chunk binary"


def _page(name: str) -> int | None:
    own = name.strip("<>").rpartition(":")[2]
    return None if own == "null" else int(own)


def record_chunks(head: dict[str, str], http: dict[str, str], parts: Iterator[bytes]) -> Iterator[tuple]:
    """Chunk rows of one record, without archive and number, holding a chunk at a time; its digest is checked."""
    page, kind, told = _page(head["WARC-Record-ID"]), head["WARC-Type"], head["WARC-Payload-Digest"].removeprefix("sha1:")
    length = int(http["Content-Length"])
    if kind == "revisit":
        for _ in parts:
            raise ValueError("a revisit with a payload")
        yield page, 0, True, kind, _page(head["WARC-Refers-To"]), length, told, None
        return
    running, n, no, held = hashlib.sha1(), 0, 0, bytearray()
    for part in parts:
        held += part
        while len(held) >= CHUNK and n + CHUNK < length:
            chunk = bytes(held[:CHUNK])
            del held[:CHUNK]
            running.update(chunk)
            n += CHUNK
            yield page, no, False, kind, None, n, base64.b32encode(running.copy().digest()).decode(), chunk
            no += 1
    running.update(held)
    n += len(held)
    digest = base64.b32encode(running.digest()).decode()
    if digest != told or n != length:
        raise ValueError(f"record {page}: payload and digest differ")
    yield page, no, True, kind, None, n, digest, bytes(held)


def read_chunks(manifest: DataFrame) -> DataFrame:
    """Chunk rows of every record of the archives: numbered, with the length and digest up to each. A revisit is
    one row without a chunk, with its response's length and digest; an empty payload one row of an empty chunk."""

    def rows(path: str) -> Iterator[tuple]:
        from pyarrow import fs

        store, at = fs.FileSystem.from_uri(path)
        with store.open_input_stream(at, compression=None) as stream:
            for number, (head, http, parts) in enumerate(read_records(stream)):
                for row in record_chunks(head, http, parts):
                    yield path, number, *row

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("warc")
        for b in batches:
            for path in b.column(0).to_pylist():
                out, size = [], 0
                for row in rows(path):
                    out.append(row)
                    size += 300 + len(row[-1] or b"")
                    if size >= BATCH:
                        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), CHUNKS)], schema=CHUNKS)
                        out, size = [], 0
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), CHUNKS)], schema=CHUNKS)

    paths = manifest.select("path")
    return paths.repartition(partitions(paths.sparkSession)).mapInArrow(run, CHUNKS_DDL)


def whole_records(chunks: DataFrame) -> DataFrame:
    """A row for each record of a chunk table: what its last chunk says of the whole, and whether its chunks are whole,
    numbered without a gap and as long together as the last one says. Bytes are summed where the chunks are, never gathered."""
    last = lambda c: F.max(F.when(F.col("last"), F.col(c))).alias(c)
    return chunks.groupBy("archive", "record_no").agg(
        *[last(c) for c in ("page_id", "record_type", "refers_to", "bytes_so_far", "digest_so_far")],
        F.count(F.lit(1)).alias("n_chunks"),
        ((F.count_if("last") == 1) & (F.max("chunk_no") + 1 == F.count(F.lit(1))) & (F.sum("chunk_no") == F.count(F.lit(1)) * (F.count(F.lit(1)) - 1) / 2)
         & (F.max("bytes_so_far") == F.coalesce(F.sum(F.octet_length("chunk")), F.max("bytes_so_far")))).alias("complete"),
    )


def archive(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """The manifest of the archives of all pages."""
    spark: SparkSession = pages.sparkSession
    ship_package(spark)
    return write_archives(classify(pages), folder or fresh_path(spark, "warc"))


def round_trip(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to, n_chunks, complete, from the chunk rows read back."""
    found = whole_records(read_chunks(archive(pages, folder)))
    return found.select("page_id", F.col("bytes_so_far").alias("payload_bytes"), F.col("digest_so_far").alias("payload_digest"), "record_type", "refers_to", "n_chunks", "complete")
