"""Operator 9: web archives.

Pages become WARC records in archives that hold one gzip stream for the whole file, as naive exporters write them. The
normaliser inflates such a stream once, front to back, rewrites every record as a gzip member of its own and writes a
sidecar index (offset, length, type, page) so that one record can be read without the rest. Reading back goes by the index.

Records with equal payloads of at least `least` bytes are stored once (the smallest page_id) and referred to by revisits.
Null payloads are empty, a null page_id stays null, rows that repeat (page_id, payload) are each a response; an
empty table gives no archive and no rows. Files of failed attempts have names of their own and are in no manifest.
"""

from __future__ import annotations

import gzip
import hashlib
import io
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table, work_dir

LEAST = 100
#: Payload bytes after which a task begins its next archive.
ARCHIVE_BYTES = 64 << 20
LEVEL = 1
MANIFEST = "archive string, sidecar string, n_records long, n_bytes long"
RECORDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def digested(pages: DataFrame) -> DataFrame:
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    return pages.select("page_id", "url", payload.alias("payload")).withColumn("digest", F.sha2("payload", 256)).withColumn("size", F.octet_length("payload").cast("long"))


def classified(pages: DataFrame, least: int = LEAST) -> DataFrame:
    """Pages with record_type and refers_to; only digests that occur twice or more are joined back."""
    marked = digested(pages)
    firsts = marked.where(F.col("size") >= least).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").drop("n")
    revisit = F.col("first").isNotNull() & (F.col("size") >= least) & ~F.col("page_id").eqNullSafe(F.col("first"))
    return marked.join(firsts, "digest", "left").select("page_id", "url", "payload", "digest", "size", F.when(revisit, "revisit").otherwise("response").alias("record_type"), F.when(revisit, F.col("first")).alias("refers_to"))


def record(page_id, url, payload: bytes, digest: str, size: int, kind: str, refers) -> bytes:
    """One WARC/1.1 record. A revisit has the HTTP head only; its full payload length is kept in an extension header."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    block = http + payload if kind == "response" else http
    target = (url or f"urn:page:{page_id}").replace("\r", "%0D").replace("\n", "%0A")
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{page_id}>", f"WARC-Target-URI: {target}", "WARC-Date: 2024-01-01T00:00:00Z", f"WARC-Payload-Digest: sha256:{digest}", f"X-Payload-Length: {size}", "Content-Type: application/http;msgtype=response", f"Content-Length: {len(block)}"]
    if kind == "revisit":
        head[2:2] = ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers}>"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def split_head(data, at: int = 0) -> tuple[dict[str, str], int]:
    end = data.index(b"\r\n\r\n", at)
    lines = bytes(data[at:end]).decode().split("\r\n")
    return dict(x.split(": ", 1) for x in lines[1:]), end + 4


def inflated_records(stream) -> Iterator[bytes]:
    """Whole records out of a gzip stream of any number of members; holds one record and one read block at a time."""
    source, held, need = gzip.GzipFile(fileobj=stream), bytearray(), 0
    while block := source.read(1 << 20):
        held += block
        at = 0
        while True:
            if (end := held.find(b"\r\n\r\n", at)) < 0:
                break
            head, body = split_head(held, at)
            need = body + int(head["Content-Length"]) + 4
            if len(held) < need:
                break
            yield bytes(held[at:need])
            at = need
        del held[:at]
    if held:
        raise ValueError("archive ends inside a record")


def member(data: bytes, level: int = LEVEL) -> bytes:
    packer = zlib.compressobj(level, wbits=31)
    return packer.compress(data) + packer.flush()


def normalise(fs: pafs.FileSystem, source: str, archive: str, sidecar: str) -> tuple[int, int]:
    """Rewrites a whole-file gzip as one member per record, with its index; returns records and bytes."""
    n = at = 0
    with fs.open_input_stream(source, compression=None) as stream, fs.open_output_stream(archive, compression=None) as out, fs.open_output_stream(sidecar, compression=None) as index:
        for data in inflated_records(stream):
            head, _ = split_head(data)
            packed = member(data)
            out.write(packed)
            index.write(f"{at}\t{len(packed)}\t{head['WARC-Type']}\t{head['WARC-Record-ID']}\n".encode())
            n, at = n + 1, at + len(packed)
    return n, at


def write_archives(df: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Writes classified() rows as normalised archives; the manifest lists the files of the attempts that counted."""

    def write(batches):
        import uuid

        fs, base = pafs.FileSystem.from_uri(folder)
        fs.create_dir(base, recursive=True)
        name, sink, packer, size = "", None, None, 0

        def close():
            sink.write(packer.flush())
            sink.close()
            n, done = normalise(fs, f"{name}.whole.gz", f"{name}.warc.gz", f"{name}.index")
            fs.delete_file(f"{name}.whole.gz")
            return pa.RecordBatch.from_pylist([{"archive": f"{name}.warc.gz", "sidecar": f"{name}.index", "n_records": n, "n_bytes": done}])

        for batch in batches:
            for row in batch.to_pylist():
                if sink is None:
                    name = f"{base}/{uuid.uuid4().hex}"
                    sink, packer, size = fs.open_output_stream(f"{name}.whole.gz", compression=None), zlib.compressobj(LEVEL, wbits=31), 0
                sink.write(packer.compress(record(row["page_id"], row["url"], row["payload"], row["digest"], row["size"], row["record_type"], row["refers_to"])))
                if (size := size + len(row["payload"])) >= archive_bytes:
                    yield close()
                    sink = None
        if sink is not None:
            yield close()

    return stored(df.mapInArrow(write, MANIFEST), "warc-manifest")


def page_of(text: str | None):
    value = (text or "")[len("<urn:page:"):-1]
    return int(value) if value.lstrip("-").isdigit() else None


def read_archives(manifest: DataFrame, folder: str) -> DataFrame:
    """Every record of the archives, by their indexes; payload digests are computed anew and must agree with the headers."""

    def read(batches):
        fs, _ = pafs.FileSystem.from_uri(folder)
        for batch in batches:
            for files in batch.to_pylist():
                rows = []
                with fs.open_input_stream(files["sidecar"], compression=None) as side:
                    entries = [x.split("\t") for x in side.read().decode().splitlines()]
                with fs.open_input_file(files["archive"]) as archive:
                    for at, length, kind, _ in entries:
                        archive.seek(int(at))
                        data = zlib.decompress(archive.read(int(length)), wbits=31)
                        head, body = split_head(data)
                        digest, size = head["WARC-Payload-Digest"].removeprefix("sha256:"), int(head["X-Payload-Length"])
                        if kind == "response":
                            payload = memoryview(data)[data.index(b"\r\n\r\n", body) + 4 : body + int(head["Content-Length"])]
                            if len(payload) != size or hashlib.sha256(payload).hexdigest() != digest:
                                raise ValueError(f"{files['archive']} at {at}: payload and header differ")
                        rows.append((page_of(head["WARC-Record-ID"]), size, digest, kind, page_of(head.get("WARC-Refers-To"))))
                        if len(rows) >= 10_000:
                            yield batch_of(rows)
                            rows = []
                if rows:
                    yield batch_of(rows)

    def batch_of(rows):
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=[x.split()[0] for x in RECORDS.split(", ")])

    spread = manifest.select("archive", "sidecar").repartition(max(1, min(manifest.count(), 10_000)), "archive")
    return spread.mapInArrow(read, RECORDS)


def read_one(folder: str, archive: str, offset: int, length: int) -> bytes:
    """A single record by its sidecar entry."""
    fs, _ = pafs.FileSystem.from_uri(folder)
    with fs.open_input_file(archive) as f:
        f.seek(offset)
        return gzip.GzipFile(fileobj=io.BytesIO(f.read(length))).read()


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = work_dir(spark, "warc")
    return read_archives(write_archives(classified(table(spark, sf_dir, "pages")), folder), folder)


SQL = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS payload, sha256(coalesce(html, '')) AS d, strlen(coalesce(html, ''))::BIGINT AS n FROM pages),
f AS (SELECT d, min(page_id) AS first FROM p WHERE n >= {LEAST} GROUP BY d)
SELECT page_id, n AS payload_bytes, p.d AS payload_digest,
       CASE WHEN first IS NOT NULL AND n >= {LEAST} AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN n >= {LEAST} AND page_id <> first THEN first END AS refers_to
FROM p LEFT JOIN f ON p.d = f.d AND n >= {LEAST}
"""
