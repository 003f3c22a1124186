"""WARC archives written and read as a chunked record table.

A payload is cut into chunk rows (record, chunk number) in the JVM; a writing task appends the chunks of one record
after the other to a gzip member and never holds a record as a whole. Reading streams the archives back into chunk rows,
each with the number of bytes and the SHA-1 of the payload up to and including it; the last chunk's are those of the payload.

Of records with equal payloads of a minimum size, the one with the largest id is written in full and the others as
revisits of it, with the digest and size of the full payload in their headers. Archives go to the shared folder through
its own file system. Each task attempt writes a file of its own, and only files of attempts that succeeded are listed in the
index, so a lost executor or a second attempt leaves nothing that is read.

Defined results. Null and empty payloads: a response with an empty payload. Null url: a urn of the id. Null ids: a record
without the id header, never the target of a revisit unless all equal ones are null. Rows equal in id and payload: of
those with the largest id, all are responses. Very large payloads: as many chunks as needed. Empty table: no archives. Other columns:
not read.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir, spill, table

CHUNK, LEAST = 64 * 1024, 1000
#: Tasks that archives are dealt to for reading; free cores take them as they come.
READ_TASKS = 512
_INDEX = "path string, page_id long"
_CHUNKS = "page_id long, record_id string, record_type string, target string, refers_to long, chunk_no int, data binary, bytes_so_far long, sha1_so_far string, is_last boolean, declared_bytes long, declared_sha1 string"


def _file_system(uri: str):
    from pyarrow import fs

    if "://" not in uri and not uri.startswith("file:"):
        uri = f"file://{uri}"
    return fs.FileSystem.from_uri(uri if not uri.startswith("file:/") or uri.startswith("file://") else "file://" + uri[5:])


def _record_id(page_id: int | None, digest: str) -> str:
    return f"urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{page_id}/{digest}')}"


def _head(r: dict, date: str) -> bytes:
    """WARC and HTTP headers of a record, up to the payload."""
    digest = "sha1:" + base64.b32encode(bytes.fromhex(r["digest"])).decode()
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {r['bytes']}\r\n\r\n".encode()
    full = r["record_type"] == "response"
    lines = [
        "WARC/1.1",
        f"WARC-Type: {r['record_type']}",
        f"WARC-Record-ID: <{_record_id(r['page_id'], r['digest'])}>",
        f"WARC-Date: {date}",
        f"WARC-Target-URI: {quote(r['url'], safe=':/?#[]@!$&()*+,;=%~') if r['url'] else 'urn:page:' + str(r['page_id'])}",
        f"WARC-Payload-Digest: {digest}",
        f"X-Payload-Bytes: {r['bytes']}",
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(http) + (r['bytes'] if full else 0)}",
    ]
    if r["page_id"] is not None:
        lines.append(f"X-Page-Id: {r['page_id']}")
    if not full:
        lines.append("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")
        lines.append(f"WARC-Refers-To: <{_record_id(r['refers_to'], r['digest'])}>")
        if r["refers_to"] is not None:
            lines.append(f"X-Refers-To-Page-Id: {r['refers_to']}")
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + http


def record_rows(pages: DataFrame, least: int = LEAST, chunk: int = CHUNK) -> DataFrame:
    """The chunked record table of ``pages(page_id, url, html)``: each record's rows follow one another, by chunk number."""
    body = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", body.alias("payload"))
    rows = rows.withColumn("digest", F.sha1("payload")).withColumn("bytes", F.octet_length("payload").cast("long"))
    # counted from slim rows, before the exchange; the payloads take part in one join only
    keep = rows.where(F.col("bytes") >= least).groupBy("digest", "bytes").agg(F.max("page_id").alias("keep"))
    rows = rows.join(keep, ["digest", "bytes"], "left")
    full = (F.col("bytes") < least) | F.col("page_id").eqNullSafe(F.col("keep"))
    rows = rows.withColumn("record_type", F.when(full, "response").otherwise("revisit")).withColumn("refers_to", F.when(~full, F.col("keep")))
    chunks = F.when(full, F.greatest(F.lit(1), F.ceil(F.col("bytes") / chunk).cast("int"))).otherwise(1)
    rows = rows.withColumn("chunks", chunks).withColumn("payload", F.when(full, F.col("payload")))
    rows = rows.withColumn("chunk_no", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    data = F.coalesce(F.substring("payload", F.col("chunk_no") * chunk + 1, F.lit(chunk)), F.lit(b""))
    return rows.select("page_id", "url", "digest", "bytes", "record_type", "refers_to", "chunks", "chunk_no", data.alias("data"))


def write_archives(records: DataFrame, folder: str, date: str = "1970-01-01T00:00:00Z") -> DataFrame:
    """Write one gzipped archive a task under ``folder`` and return the index ``path, page_id``; runs when the result is used."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = path = pack = None
        sent = hashlib.sha1()
        for b in batches:
            ids = []
            for r in b.to_pylist():
                if out is None:
                    files, base = _file_system(folder)
                    files.create_dir(base, recursive=True)
                    name = f"pages-{TaskContext.get().partitionId():05d}-{uuid.uuid4().hex}.warc.gz"
                    path, out = f"{folder}/{name}", files.open_output_stream(f"{base}/{name}", compression=None)
                if r["chunk_no"] == 0:
                    pack, sent = zlib.compressobj(6, zlib.DEFLATED, 31), hashlib.sha1()
                    out.write(pack.compress(_head(r, date)))
                    ids.append(r["page_id"])
                sent.update(r["data"])
                out.write(pack.compress(r["data"]))
                if r["chunk_no"] == r["chunks"] - 1:
                    if r["record_type"] == "response" and sent.hexdigest() != r["digest"]:
                        raise ValueError(f"chunks of page {r['page_id']} do not make up its payload")
                    out.write(pack.compress(b"\r\n\r\n") + pack.flush())
            yield pa.RecordBatch.from_arrays([pa.array([path] * len(ids), pa.string()), pa.array(ids, pa.int64())], ["path", "page_id"])
        if out is not None:
            out.close()

    return records.mapInArrow(write, _INDEX)


class _Stream:
    """Bytes of a gzip file of many members, read in pieces."""

    def __init__(self, raw, piece: int):
        self.raw, self.piece, self.unpack, self.held, self.rest = raw, piece, zlib.decompressobj(31), b"", b""

    def _more(self) -> bool:
        while True:
            packed = self.rest or self.raw.read(self.piece)
            self.rest = b""
            if not packed:
                return False
            if self.unpack.eof:
                self.unpack = zlib.decompressobj(31)
            got = self.unpack.decompress(packed, self.piece)
            self.rest = self.unpack.unconsumed_tail or self.unpack.unused_data
            if got:
                self.held += got
                return True

    def until(self, mark: bytes, most: int = 1 << 20) -> bytes:
        """What comes before ``mark``, which is passed over; nothing at the end of the file."""
        while (at := self.held.find(mark)) < 0:
            if len(self.held) > most:
                raise ValueError("header too long")
            if not self._more():
                return b""
        got, self.held = self.held[:at], self.held[at + len(mark) :]
        return got

    def pieces(self, size: int) -> Iterator[bytes]:
        while size:
            if not self.held and not self._more():
                raise ValueError("archive ends within a record")
            got, self.held = self.held[:size], self.held[size:]
            size -= len(got)
            yield got


def _records(stream: _Stream, chunk: int, with_data: bool) -> Iterator[dict]:
    while head := stream.until(b"\r\n\r\n"):
        fields = dict(line.split(": ", 1) for line in head.decode().lstrip("\r\n").split("\r\n")[1:])
        left = int(fields["Content-Length"])
        http = stream.until(b"\r\n\r\n")
        left -= len(http) + 4
        base = {
            "page_id": int(fields["X-Page-Id"]) if "X-Page-Id" in fields else None,
            "record_id": fields["WARC-Record-ID"].strip("<>"),
            "record_type": fields["WARC-Type"],
            "target": fields["WARC-Target-URI"],
            "refers_to": int(fields["X-Refers-To-Page-Id"]) if "X-Refers-To-Page-Id" in fields else None,
            "declared_bytes": int(fields["X-Payload-Bytes"]),
            "declared_sha1": base64.b32decode(fields["WARC-Payload-Digest"].removeprefix("sha1:")).hex(),
        }
        digest, n, no = hashlib.sha1(), 0, 0
        parts: list[bytes] = []
        held = 0
        for piece in stream.pieces(left):
            parts.append(piece)
            held += len(piece)
            n += len(piece)
            digest.update(piece)
            if held >= chunk and n < left:
                yield base | {"chunk_no": no, "data": b"".join(parts) if with_data else None, "bytes_so_far": n, "sha1_so_far": digest.hexdigest(), "is_last": False}
                parts, held, no = [], 0, no + 1
        yield base | {"chunk_no": no, "data": b"".join(parts) if with_data else None, "bytes_so_far": n, "sha1_so_far": digest.hexdigest(), "is_last": True}
        stream.until(b"\r\n\r\n")


def read_archives(archives: DataFrame, chunk: int = CHUNK, with_data: bool = True, tasks: int = READ_TASKS) -> DataFrame:
    """The chunk rows of the archives listed in ``archives(path)``, dealt to ``tasks`` tasks: a list of paths is so small that
    it would else be read, and every archive with it, by one."""
    names = [f.split(" ")[0] for f in _CHUNKS.split(", ")]
    types = [pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int32(), pa.binary(), pa.int64(), pa.string(), pa.bool_(), pa.int64(), pa.string()]

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for path in b.column(0).to_pylist():
                files, inner = _file_system(path)
                with files.open_input_stream(inner, compression=None) as raw:
                    rows: list[dict] = []
                    for r in _records(_Stream(raw, chunk), chunk, with_data):
                        rows.append(r)
                        if len(rows) >= (64 if with_data else 1024):
                            yield pa.RecordBatch.from_arrays([pa.array([x[c] for x in rows], t) for c, t in zip(names, types)], names)
                            rows = []
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array([x[c] for x in rows], t) for c, t in zip(names, types)], names)

    return archives.select("path").repartition(tasks, "path").mapInArrow(read, _CHUNKS)


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    index = spill(write_archives(record_rows(table(spark, sf_dir, "pages").select("page_id", "url", "html")), folder), "warc-index")
    paths = spill(index.groupBy("path").agg(F.count("*").alias("n")), "warc-paths")
    chunks = read_archives(paths, with_data=False, tasks=max(1, min(READ_TASKS, paths.count())))
    full = F.col("record_type") == "response"
    return chunks.where("is_last").select(
        "page_id",
        F.when(full, F.col("bytes_so_far")).otherwise(F.col("declared_bytes")).alias("payload_bytes"),
        F.when(full, F.col("sha1_so_far")).otherwise(F.col("declared_sha1")).alias("payload_digest"),
        "record_type",
        "refers_to",
    )


QUERIES = {"op8_warc": op8_warc}
ORACLES = {
    "op8_warc": """
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS n, sha1(coalesce(html, '')) AS d FROM pages),
m AS (SELECT *, max(page_id) OVER (PARTITION BY d, n) AS top FROM p)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, d AS payload_digest,
  CASE WHEN n < 1000 OR page_id IS NOT DISTINCT FROM top THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN n < 1000 OR page_id IS NOT DISTINCT FROM top THEN NULL ELSE top END AS refers_to
FROM m
"""
}
