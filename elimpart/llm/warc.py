"""WARC archives: a writer of one gzip member per record, and a sequential reader that verifies digests.

Archives are files in the folder that driver and executors share, written and read through pyarrow's file systems
(local, HDFS, S3, GCS, by the folder's URI). Each task writes its own files, rolls them at ROLL bytes, and reports their
paths; only the reported files count, so a task that is run again leaves a stray file and no double record.

The reader is sequential: it feeds blocks of READ bytes to an incremental inflater, begins a new one at each member's
end, cuts head and block by Content-Length, and checks the SHA-1 digests of block and payload. A record is in memory
once, a file never.

Equal payloads: the record of the largest page_id is the response and holds the payload; the others are revisits of
the identical-payload-digest kind, which hold the HTTP head alone. Repeated rows of that page_id are responses all.

Defined cases: a null html is an empty payload; a null url is written as urn:page:<id>; a null page_id never is
referred to, unless all records of the payload have none, and then all are responses; an empty table writes nothing.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import keep, shared_folder

#: Bytes after which a task begins a new archive, and bytes read at a time.
ROLL, READ = 256 << 20, 1 << 18
DATE = "2024-01-01T00:00:00Z"
ROWS = "page_id long, uri string, record_type string, payload binary, payload_bytes long, payload_digest string, refers_to long"


def sha1_base32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data, usedforsecurity=False).digest()).decode()


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One record, its member not yet compressed."""
    name = "none" if page_id is None else str(page_id)
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http + payload if refers_to is None else http
    uri = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url) if url else f"urn:page:{name}"
    head = [
        "WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'urn:page:{name}')}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {uri}",
        f"WARC-Payload-Digest: sha1:{sha1_base32(payload)}", f"WARC-Block-Digest: sha1:{sha1_base32(block)}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", f"X-Page-Id: {name}",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'urn:page:{refers_to}')}>", f"X-Refers-To-Page: {refers_to}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def member(data: bytes) -> bytes:
    c = zlib.compressobj(1, zlib.DEFLATED, 31)
    return c.compress(data) + c.flush()


def members(stream) -> Iterator[bytes]:
    """The inflated members of a gzip stream, one after another; raises where the last is cut off."""
    inflate, parts, begun = zlib.decompressobj(31), [], False
    while data := stream.read(READ):
        while data:
            begun = True
            parts.append(inflate.decompress(data))
            data = inflate.unused_data
            if inflate.eof:
                yield b"".join(parts)
                inflate, parts, begun = zlib.decompressobj(31), [], False
    if begun:
        raise ValueError("the archive ends within a member")


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    """Head fields (lower-case names) and block of a record; raises where framing or block digest is wrong."""
    head, sep, rest = data.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    if not sep or not lines[0].startswith("WARC/"):
        raise ValueError("no WARC head")
    fields = {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in lines[1:])}
    n = int(fields["content-length"])
    block = rest[:n]
    if len(block) != n or rest[n:] != b"\r\n\r\n":
        raise ValueError("the record does not end where Content-Length says")
    if (d := fields.get("warc-block-digest")) and d != f"sha1:{sha1_base32(block)}":
        raise ValueError("the block does not match its digest")
    return fields, block


def payload_of(fields: dict[str, str], block: bytes) -> tuple[bytes, int]:
    """Payload and its full length; a revisit's is empty but keeps the length of its HTTP head. Raises on a wrong digest."""
    http, _, body = block.partition(b"\r\n\r\n")
    n = int(re.search(rb"(?im)^content-length:\s*(\d+)", http)[1])
    if fields["warc-type"] == "response":
        if len(body) != n or fields.get("warc-payload-digest") != f"sha1:{sha1_base32(body)}":
            raise ValueError("the payload does not match its digest")
    return body, n


def resolve(pages: DataFrame) -> DataFrame:
    """page_id, url, html and refers_to. Copies are counted with partial sums; the join is one Spark can split where a payload is hot."""
    base = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html")).withColumn("digest", F.unhex(F.sha1("html")))
    best = base.groupBy("digest").agg(F.max("page_id").alias("best"), F.count("*").alias("n")).filter("n > 1").select("digest", "best")
    return base.join(best, "digest", "left").select("page_id", "url", "html", F.when(F.col("page_id").isNull() | (F.col("page_id") < F.col("best")), F.col("best")).alias("refers_to"))


def write(pages: DataFrame, folder: str, roll: int = ROLL) -> DataFrame:
    """Write a record for each row of resolve()'s columns; the paths of the archives and their records."""

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, root = pafs.FileSystem.from_uri(folder)
        system.create_dir(root, recursive=True)
        out, name, size, n = None, "", 0, 0
        done: list[tuple[str, int]] = []
        try:
            for batch in batches:
                cols = [batch.column(i) for i in range(4)]
                for k in range(batch.num_rows):
                    if out is None:
                        name, size, n = f"{uuid.uuid4().hex}.warc.gz", 0, 0
                        out = system.open_output_stream(f"{root}/{name}", compression=None)
                    page_id, url, html, refers = (c[k].as_py() for c in cols)
                    data = member(record(page_id, url, html.encode("utf-8"), refers))
                    out.write(data)
                    size += len(data)
                    n += 1
                    if size >= roll:
                        out.close()
                        done.append((name, n))
                        out = None
        finally:
            if out is not None:
                out.close()
        if out is not None:
            done.append((name, n))
        yield pa.RecordBatch.from_arrays([pa.array([f"{folder}/{x}" for x, _ in done], pa.string()), pa.array([x for _, x in done], pa.int64())], names=["path", "records"])

    return pages.mapInArrow(put, "path string, records long")


def read(archives: DataFrame, with_payload: bool = True) -> DataFrame:
    """The records of the archives in column `path`, in file order. A damaged record fails the query."""

    def get(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("page_id", pa.int64()), ("uri", pa.string()), ("record_type", pa.string()), ("payload", pa.binary()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("refers_to", pa.int64())])
        rows, held = [], 0
        for batch in batches:
            for path in batch.column(0).to_pylist():
                system, at = pafs.FileSystem.from_uri(path)
                with system.open_input_stream(at, compression=None) as stream:
                    for data in members(stream):
                        f, block = parse(data)
                        body, n = payload_of(f, block)
                        page = f.get("x-page-id")
                        rows.append((None if page in (None, "none") else int(page), f.get("warc-target-uri"), f["warc-type"], body if with_payload else None, n, f["warc-payload-digest"].removeprefix("sha1:"), int(f["x-refers-to-page"]) if "x-refers-to-page" in f else None))
                        held += len(body) if with_payload else 100
                        if held > 8 << 20:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)
                            rows, held = [], 0
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)

    return archives.select("path").mapInArrow(get, ROWS)


def round_trip(pages: DataFrame) -> DataFrame:
    """Write all pages to archives in the shared folder and read the archives back."""
    spark = pages.sparkSession
    made = keep(write(resolve(pages), shared_folder(spark)))
    n = max(1, made.count())
    return read(made.select("path").repartitionByRange(n, "path"), with_payload=False).drop("payload")
