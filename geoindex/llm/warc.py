"""WARC archives: writing, the gzip normaliser with its offset index, and reading back.

Archives are first written the way many tools do it: one gzip stream over a whole
file. The normaliser inflates such a stream once, in bounded memory, rewrites
every record as a gzip member of its own and writes a side file of offsets, so
that any record can be read alone afterwards.
"""

from __future__ import annotations

import hashlib
import io
import json
import os
import uuid
import zlib
from collections.abc import Iterator
from datetime import UTC, datetime

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import files
from .common import materialise, scratch_path
from .worker import arrow_map

#: payloads shorter than this are never revisits; bytes of html planned for one archive; bytes read at a time
LEAST_REVISIT, ARCHIVE_BYTES, CHUNK = 100, 16 << 20, 1 << 20
_DATE = datetime(2024, 1, 1, tzinfo=UTC).strftime("%Y-%m-%dT%H:%M:%SZ")
_LEVEL = 4


def record_id(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>"


def record(page_id: int, url: str, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One record; a revisit holds no payload but names the record that does."""
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: {record_id(page_id)}", f"WARC-Date: {_DATE}", f"WARC-Target-URI: {url}", f"WARC-Payload-Digest: sha256:{digest}", f"Page-ID: {page_id}", f"Payload-Length: {len(payload)}"]
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    body = http + (payload if refers_to is None else b"")
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(refers_to)}", f"Refers-To-Page-ID: {refers_to}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


def _header(block: bytes) -> dict[str, str]:
    lines = block.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError(f"not a WARC record: {lines[0][:40]!r}")
    return {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    """Header fields and payload (the body after the HTTP header) of one record."""
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = _header(head)
    body = rest[: int(fields["content-length"])]
    return fields, body.partition(b"\r\n\r\n")[2]


def inflate(stream) -> Iterator[bytes]:
    """Bytes of a gzip file of one or many members, read once."""
    z = zlib.decompressobj(31)
    while data := stream.read(CHUNK):
        while data:
            yield z.decompress(data, CHUNK) if not z.eof else b""
            if z.eof:
                data, z = z.unused_data, zlib.decompressobj(31)
            else:
                data = z.unconsumed_tail
    yield z.flush()


def records_of(chunks: Iterator[bytes]) -> Iterator[bytes]:
    """Whole records, cut by their Content-Length; holds one record and one chunk."""
    held = bytearray()
    for chunk in chunks:
        held += chunk
        at = 0
        while (end := held.find(b"\r\n\r\n", at)) >= 0:
            size = end + 4 + int(_header(bytes(held[at:end]))["content-length"]) + 4
            if len(held) < size:
                break
            yield bytes(held[at:size])
            at = size
        del held[:at]
    if held:
        raise ValueError("truncated record at the end of the archive")


def normalise(source: str, target: str) -> int:
    """Rewrite an archive with one gzip member a record, and its index at ``target``.idx (JSON lines); returns the records."""
    store, path = files.file_system(source)
    out_store, out_path = files.file_system(target)
    out_store.create_dir(os.path.dirname(out_path), recursive=True)
    part = f"{out_path}.{uuid.uuid4().hex}"
    at, index = 0, io.StringIO()
    n = 0
    with store.open_input_stream(path, compression=None) as src, out_store.open_output_stream(part, compression=None) as out:
        for data in records_of(inflate(src)):
            fields = _header(data.partition(b"\r\n\r\n")[0])
            z = zlib.compressobj(_LEVEL, zlib.DEFLATED, 31)
            member = z.compress(data) + z.flush()
            out.write(member)
            index.write(json.dumps({"offset": at, "length": len(member), "id": fields["warc-record-id"], "type": fields["warc-type"], "uri": fields["warc-target-uri"]}) + "\n")
            at += len(member)
            n += 1
    out_store.move(part, out_path)
    files.put(f"{target}.idx", index.getvalue().encode())
    return n


def read_indexed(path: str) -> Iterator[tuple[dict[str, str], bytes]]:
    """All records of a normalised archive, each inflated alone from its indexed place."""
    entries = [json.loads(x) for x in files.get(f"{path}.idx").decode().splitlines()]
    store, inner = files.file_system(path)
    with store.open_input_file(inner) as f:
        for e in entries:
            f.seek(e["offset"])
            yield parse(zlib.decompress(f.read(e["length"]), 31))


def with_revisits(pages: DataFrame) -> DataFrame:
    """Pages with payload digest and refers_to: the smallest page_id with the same payload of LEAST_REVISIT bytes or more, null for that page itself."""
    html = F.coalesce(F.col("html").cast("string"), F.lit(""))
    known = pages.select(F.col("page_id").cast("long"), F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"), html.alias("html"), F.sha2(F.encode(html, "UTF-8"), 256).alias("digest"))
    # only page_id and digest meet by digest; the payloads are dealt by page_id, so that a page of many copies is spread
    long_ = known.where((F.octet_length("html") >= LEAST_REVISIT) & F.col("page_id").isNotNull()).select("page_id", "digest")
    first = long_.groupBy("digest").agg(F.min("page_id").alias("first"), F.max("page_id").alias("last")).where("first < last")
    again = long_.distinct().join(first, "digest").where("page_id <> first").select(F.col("page_id").alias("_page"), F.col("digest").alias("_digest"), "first")
    joined = known.join(again, (F.col("page_id") == F.col("_page")) & (F.col("digest") == F.col("_digest")), "left")
    return joined.select("page_id", "url", "html", "digest", F.col("first").alias("refers_to"))


def write_archives(pages: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Write every page as a record, a gzip stream a file of about ``archive_bytes`` of payload; returns (path, records) of the files, materialised."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task, number, n, size, out, z = TaskContext.get().partitionId(), 0, 0, 0, None, None

        def close() -> pa.RecordBatch:
            nonlocal number, n, size, out
            out.write(z.flush())
            out.close()
            store.move(part, path)
            row = pa.RecordBatch.from_pydict({"path": [archive], "records": [n]})
            number, n, size, out = number + 1, 0, 0, None
            return row

        for batch in batches:
            for r in range(batch.num_rows):
                if out is None:
                    archive = f"{folder}/part-{task:06d}-{number:06d}.warc.gz"
                    store, path = files.file_system(archive)
                    part = f"{path}.{uuid.uuid4().hex}"
                    store.create_dir(folder_of(path), recursive=True)
                    out, z = store.open_output_stream(part, compression=None), zlib.compressobj(_LEVEL, zlib.DEFLATED, 31)
                page, url, html, digest, first = (batch.column(c)[r].as_py() for c in ("page_id", "url", "html", "digest", "refers_to"))
                payload = html.encode()
                out.write(z.compress(record(page, url.replace("\r", "%0D").replace("\n", "%0A"), payload, digest, first)))
                n, size = n + 1, size + len(payload)
                if size >= archive_bytes:
                    yield close()
        if out is not None:
            yield close()

    return materialise(arrow_map(pages, write, "path string, records long"), "archives")


def folder_of(path: str) -> str:
    return os.path.dirname(path)


def normalise_archives(archives: DataFrame) -> DataFrame:
    """Normalise the archives listed by path; returns (path, records) of the new ones, materialised."""

    def rewrite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for path in b.column("path").to_pylist():
                target = path.replace(".warc.gz", ".norm.warc.gz")
                yield pa.RecordBatch.from_pydict({"path": [target], "records": [normalise(path, target)]})

    return materialise(arrow_map(_spread(archives), rewrite, "path string, records long"), "normalised")


def _spread(archives: DataFrame) -> DataFrame:
    return archives.repartition(4 * archives.sparkSession.sparkContext.defaultParallelism, "path")


def read_archives(archives: DataFrame) -> DataFrame:
    """Per record of normalised archives: page_id, url, payload_bytes, payload_digest, record_type, refers_to; a payload's digest is taken from its bytes."""
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to"]

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = lambda x: None if x in (None, "None") else int(x)
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64()]
        for b in batches:
            for path in b.column("path").to_pylist():
                rows = []
                for f, payload in read_indexed(path):
                    if len(rows) == 4096:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names)
                        rows = []
                    here = f["warc-type"] == "response"
                    digest = hashlib.sha256(payload).hexdigest() if here else f["warc-payload-digest"].removeprefix("sha256:")
                    rows.append((number(f["page-id"]), f["warc-target-uri"], len(payload) if here else int(f["payload-length"]), digest, f["warc-type"], number(f.get("refers-to-page-id"))))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names)

    return arrow_map(_spread(archives), read, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long")


def archive_round_trip(pages: DataFrame) -> DataFrame:
    """Write, normalise and read back all pages.

    A null html is an empty payload, a null url an empty one; a null page_id is
    kept, is never a first page and revisits none; pages with equal page_id and payload are all
    responses if theirs is the smallest id. An empty table gives no files and no
    rows; other columns are not read.
    """
    folder = scratch_path(pages.sparkSession, "warc")
    return read_archives(normalise_archives(write_archives(with_revisits(pages), folder)))


def oracle_sql() -> str:
    return f"""
WITH p AS (SELECT page_id, url, coalesce(html, '') AS h, sha256(coalesce(html, '')) AS d, octet_length(encode(coalesce(html, ''))) AS n FROM pages),
f AS (SELECT d, min(page_id) AS first FROM p WHERE n >= {LEAST_REVISIT} GROUP BY d)
SELECT page_id, coalesce(url, '') AS url, CAST(n AS BIGINT) AS payload_bytes, d AS payload_digest, CASE WHEN first <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN first <> page_id THEN first END AS refers_to FROM p LEFT JOIN f USING (d)"""
