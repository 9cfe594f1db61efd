"""WARC archives with a chunked record table (operator 2).

Writing: payload digests and sizes are computed in the plan; of records with equal payloads of at
least ``least_shared`` bytes the one with the largest key is a response, the others are revisits
that refer to it. Every task streams its records into archives in the shared folder, one gzip
member per record, payloads in slices of ``chunk`` bytes, and returns a manifest of segments (path, offset,
length, records). File names hold a fresh identifier, so a task run twice leaves a file that no
manifest names; only committed manifest rows are read.

Reading: a segment is decompressed member by member in pieces of bounded size. A payload becomes
rows of record identifier and chunk number, each with its bytes, offset and the digest of the payload up to there, so
neither side ever holds a whole record, and a record is complete where ``is_last`` is set.

Edge cases: null html is the empty payload; an empty payload has one empty chunk; a null key is
written as ``null`` and, among equal payloads, never the response unless all keys are null; rows
that share the largest key are all responses; an empty table writes no archive; a null url leaves its header out.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir, table, written

MANIFEST = "path string, offset long, length long, records long"
CHUNKS = "page_id long, record_id string, record_type string, refers_to long, chunk_no long, offset long, data binary, sha1 string, is_last boolean, declared_bytes long, declared_sha1 string"


@dataclass(frozen=True)
class WarcSpec:
    least_shared: int = 1000
    chunk: int = 1 << 16
    segment: int = 64 << 20
    file: int = 1 << 30
    date: str = "2000-01-01T00:00:00Z"
    most_broadcast: int = 1_000_000


def classified(pages: DataFrame, spec: WarcSpec, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, html, sha1, refers_to): ``refers_to`` is null for responses."""
    html = F.coalesce(F.col(html_col).cast("string"), F.lit(""))
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), html.alias("html"), F.sha1(html.cast("binary")).alias("sha1"))
    shared = rows.filter(F.octet_length("html") >= spec.least_shared).groupBy("sha1").agg(F.max("page_id").alias("first"), F.count("*").alias("n")).filter("n > 1 and first is not null")
    shared = written(shared.select(F.col("sha1").alias("shared_sha1"), "first"), "warc-shared")
    if shared.count() <= spec.most_broadcast:
        shared = F.broadcast(shared)
    refers = F.when(F.col("page_id").isNull() | (F.col("page_id") < F.col("first")), F.col("first"))
    return rows.join(shared, F.col("sha1") == F.col("shared_sha1"), "left").select("page_id", "url", "html", "sha1", refers.alias("refers_to"))


def record_head(page_id, url, sha1: str, size: int, refers_to, date: str) -> tuple[bytes, bytes]:
    """The WARC header and the HTTP header of one record."""
    import base64

    digest = base64.b32encode(bytes.fromhex(sha1)).decode()
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    name = lambda x: f"<urn:page:{'null' if x is None else x}>"
    lines = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: {name(page_id)}", f"WARC-Date: {date}", f"WARC-Payload-Digest: sha1:{digest}"]
    if url is not None:
        lines.append("WARC-Target-URI: " + "".join(c if c > " " else f"%{ord(c):02X}" for c in url))
    if refers_to is not None:
        lines += [f"WARC-Refers-To: {name(refers_to)}", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    block = len(http) + (size if refers_to is None else 0)
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {block}"]
    return ("\r\n".join(lines) + "\r\n\r\n").encode("utf-8", "surrogatepass"), http


def written_archives(records: DataFrame, folder: str, spec: WarcSpec = WarcSpec()) -> DataFrame:
    """The manifest of the archives that hold ``records`` (page_id, url, html, sha1, refers_to)."""

    def run(batches: Iterator) -> Iterator:
        import zlib

        import pyarrow as pa
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(folder)
        sink, path, begin, count, done = None, "", 0, 0, []

        def put(page_id, url, payload, sha1, refers_to) -> None:
            pack = zlib.compressobj(1, zlib.DEFLATED, 31)
            head, http = record_head(page_id, url, sha1, len(payload), refers_to, spec.date)
            sink.write(pack.compress(head + http))
            if refers_to is None:
                for at in range(0, len(payload), spec.chunk):
                    sink.write(pack.compress(payload[at : at + spec.chunk]))
            sink.write(pack.compress(b"\r\n\r\n"))
            sink.write(pack.flush())

        def rows(segments):
            return pa.RecordBatch.from_arrays([pa.array([s[0] for s in segments], pa.string()), *[pa.array([s[j] for s in segments], pa.int64()) for j in (1, 2, 3)]], names=["path", "offset", "length", "records"])

        for b in batches:
            for i in range(b.num_rows):
                if sink is None:
                    path, begin, count = f"{root}/part-{uuid.uuid4().hex}.warc.gz", 0, 0
                    store.create_dir(root, recursive=True)
                    sink = store.open_output_stream(path, compression=None)
                payload = b.column(2)[i].as_buffer()
                put(b.column(0)[i].as_py(), b.column(1)[i].as_py(), memoryview(payload), b.column(3)[i].as_py(), b.column(4)[i].as_py())
                count += 1
                if (end := sink.tell()) - begin >= spec.segment:
                    done.append((path, begin, end - begin, count))
                    begin, count = end, 0
                    if end >= spec.file:
                        sink.close()
                        sink = None
        if sink is not None:
            if count:
                done.append((path, begin, sink.tell() - begin, count))
            sink.close()
        if done:
            yield rows(done)

    return records.mapInArrow(run, MANIFEST)


class Members:
    """Bytes of the gzip members of a segment, read in bounded pieces."""

    def __init__(self, source, length: int, piece: int) -> None:
        import zlib

        self.source, self.left, self.piece, self.zlib = source, length, piece, zlib
        self.raw, self.ready, self.unpack = b"", bytearray(), None

    def more(self) -> bool:
        """Decompresses at least a byte; false at the end of the segment."""
        while True:
            if self.unpack is None:
                self.unpack = self.zlib.decompressobj(31)
            if not self.raw and self.left:
                self.raw = self.source.read(min(self.piece, self.left))
                self.left -= len(self.raw)
            if not self.raw:
                return False
            out = self.unpack.decompress(self.raw, self.piece)
            self.raw = self.unpack.unconsumed_tail
            if self.unpack.eof:
                self.raw, self.unpack = self.unpack.unused_data, None
            if out:
                self.ready += out
                return True

    def until(self, mark: bytes) -> bytes | None:
        seen = 0
        while (at := self.ready.find(mark, seen)) < 0:
            seen = max(0, len(self.ready) - len(mark))
            if not self.more():
                return None
        out = bytes(self.ready[:at])
        del self.ready[: at + len(mark)]
        return out

    def take(self, n: int) -> bytes:
        while len(self.ready) < n and self.more():
            pass
        out = bytes(self.ready[:n])
        del self.ready[:n]
        return out


def chunks(manifest: DataFrame, spec: WarcSpec = WarcSpec(), payload: bool = True) -> DataFrame:
    """The record table: a row for every chunk of every record; ``data`` is null without ``payload``."""
    root = None

    def run(batches: Iterator) -> Iterator:
        import base64
        import hashlib

        import pyarrow as pa
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(root)
        names = [x.split()[0] for x in CHUNKS.split(", ")]
        kinds = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.string(), pa.bool_(), pa.int64(), pa.string()]
        held, size = [], 0

        def batch(rows):
            return pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], k) for j, k in enumerate(kinds)], names=names)

        def number(name: str | None):
            tail = (name or "").strip("<>").rpartition(":")[2]
            return int(tail) if tail not in ("", "null") else None

        for b in batches:
            for path, offset, length in zip(*(b.column(j).to_pylist() for j in range(3))):
                with store.open_input_file(path) as source:
                    source.seek(offset)
                    members = Members(source, length, spec.chunk)
                    while (head := members.until(b"\r\n\r\n")) is not None:
                        fields = dict(x.split(": ", 1) for x in head.decode("utf-8", "surrogatepass").split("\r\n")[1:])
                        http = members.until(b"\r\n\r\n")
                        declared = int(dict(x.split(": ", 1) for x in http.decode().split("\r\n")[1:])["Content-Length"])
                        left = int(fields["Content-Length"]) - len(http) - 4
                        shown = base64.b32decode(fields["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
                        base = (number(fields["WARC-Record-ID"]), fields["WARC-Record-ID"], fields["WARC-Type"], number(fields.get("WARC-Refers-To")))
                        running, at, k = hashlib.sha1(), 0, 0
                        while True:
                            data = members.take(min(spec.chunk, left))
                            running.update(data)
                            left -= len(data)
                            last = not left or not data
                            held.append((*base, k, at, data if payload else None, running.hexdigest(), last, declared, shown))
                            size += len(data) if payload else 0
                            at, k = at + len(data), k + 1
                            if size >= 4 << 20 or len(held) >= 5000:
                                yield batch(held)
                                held, size = [], 0
                            if last:
                                break
                        members.take(4)
        if held:
            yield batch(held)

    root = shared_dir(manifest.sparkSession)
    return manifest.repartition(max(1, manifest.count())).mapInArrow(run, CHUNKS)


def per_record(rows: DataFrame) -> DataFrame:
    """A row per record from its last chunk; a revisit's size and digest are its declared ones."""
    revisit = F.col("record_type") == "revisit"
    read = F.col("offset") + F.coalesce(F.octet_length("data"), F.lit(0))
    return rows.filter("is_last").select(
        "page_id",
        F.col("declared_bytes").alias("payload_bytes"),
        F.when(revisit, F.col("declared_sha1")).otherwise(F.col("sha1")).alias("payload_digest"),
        "record_type",
        "refers_to",
        (F.col("chunk_no") + 1).alias("n_chunks"),
        (revisit | ((F.col("sha1") == F.col("declared_sha1")) & (F.col("data").isNull() | (read == F.col("declared_bytes"))))).alias("intact"),
    )


def archived(pages: DataFrame, spec: WarcSpec = WarcSpec(), **columns: str) -> DataFrame:
    """Writes the archives of ``pages`` into the shared folder and returns their manifest."""
    folder = f"{shared_dir(pages.sparkSession)}/warc-{uuid.uuid4().hex}"
    return written(written_archives(classified(pages, spec, **columns), folder, spec), "warc-manifest")


def op2_warc_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    return per_record(chunks(archived(table(spark, sf_dir, "pages")), payload=False))


QUERIES = {"op2_warc_archive": op2_warc_archive}
SQL = {
    "op2_warc_archive": """
WITH p AS (SELECT page_id, coalesce(html, '') AS html, octet_length(encode(coalesce(html, ''))) AS n FROM pages),
g AS (SELECT html, max(page_id) AS first FROM p WHERE n >= 1000 GROUP BY html HAVING count(*) > 1),
o AS (SELECT p.page_id, p.n, sha1(p.html) AS h, CASE WHEN p.page_id IS NULL OR p.page_id < g.first THEN g.first END AS r FROM p LEFT JOIN g ON g.html = p.html)
SELECT page_id, n::BIGINT AS payload_bytes, h AS payload_digest, CASE WHEN r IS NULL THEN 'response' ELSE 'revisit' END AS record_type, r AS refers_to,
       CASE WHEN r IS NULL THEN greatest(1, (n + 65535) // 65536) ELSE 1 END::BIGINT AS n_chunks, true AS intact FROM o"""
}
