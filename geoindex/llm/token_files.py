"""Token-id files: frequency-ranked ids in byte-aligned variable-length coding.

A file holds documents that follow each other in the order of doc_id. Ids are
replaced by their rank in the frequency order of the whole corpus, four ranks
share one control byte (two bits each: bytes of the rank less one), and all
control bytes stand apart from the data bytes, so that decoding is a table
lookup, a running sum and a gather.

Texts are encoded once into plain files, which are counted as they are written;
when the counts of all documents are known, every plain file is replaced by its
coded one. The ids by rank are a file of the folder (RANKS, u32).

Layout (little endian): magic, version, numbers of documents, ids and documents
without doc_id (four u64 after the magic; these come first), doc_id (i64) and
number of ids (u32) of each document, control bytes, data bytes. Plain files
have the ids themselves in place of the last two, in the least width that holds
the vocabulary.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import files
from . import kernels as K
from .common import materialise, scratch_path
from .packing import END_ID
from .tokens import cache_for, with_end
from .worker import arrow_map

MAGIC = b"RANKVB02"
#: file of the ids by rank
RANKS = "ranks.u32"
#: text bytes that one file is planned for
FILE_BYTES = 16 << 20
#: values coded or decoded at once (a multiple of four)
CHUNK = 1 << 20
#: bytes of the four values under every control byte
_SIZES = ((np.arange(256)[:, None] >> np.array([0, 2, 4, 6]) & 3) + 1).astype(np.uint8)


def encode_ranks(ranks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Control bytes and data bytes of 32-bit values."""
    n = len(ranks)
    values = np.zeros(-(-n // 4) * 4, np.uint32)
    values[:n] = ranks
    size = 1 + (values > 0xFF).astype(np.uint8) + (values > 0xFFFF) + (values > 0xFFFFFF)
    quads = (size - 1).reshape(-1, 4).astype(np.uint8)
    control = quads[:, 0] | quads[:, 1] << 2 | quads[:, 2] << 4 | quads[:, 3] << 6
    raw = values.astype("<u4").view(np.uint8).reshape(-1, 4)
    return control, raw[np.arange(4) < size[:, None]]


def decode_ranks(control: np.ndarray, data: np.ndarray, n: int) -> np.ndarray:
    """The ``n`` values under the control bytes."""
    size = _SIZES[control].ravel()
    first = np.cumsum(size, dtype=np.int64) - size
    out = data[first].astype(np.uint32)
    for k in range(1, int(size.max(initial=1))):
        more = np.flatnonzero(size > k)
        out[more] |= data[first[more] + k].astype(np.uint32) << np.uint32(8 * k)
    return out[:n]


def _head(version: int, doc_ids: np.ndarray, none: int, counts: np.ndarray) -> bytes:
    return MAGIC + struct.pack("<4Q", version, len(doc_ids), int(counts.sum()), none) + doc_ids.astype("<i8").tobytes() + counts.astype("<u4").tobytes()


def _parts(blob: bytes) -> tuple[int, int, np.ndarray, np.ndarray, int, int]:
    """Version, documents without id, doc_ids, ids per document, number of ids, and where the rest begins."""
    if blob[:8] != MAGIC:
        raise ValueError("not a token-id file")
    version, docs, n, none = struct.unpack_from("<4Q", blob, 8)
    return version, none, np.frombuffer(blob, "<i8", docs, 40), np.frombuffer(blob, "<u4", docs, 40 + 8 * docs), n, 40 + 12 * docs


def plain_file(doc_ids: np.ndarray, none: int, counts: np.ndarray, ids: np.ndarray) -> bytes:
    return _head(ids.dtype.itemsize << 8, doc_ids, none, counts) + ids.tobytes()


def encode_file(blob: bytes, rank_of: np.ndarray) -> bytes:
    """The coded file of a plain one."""
    version, none, doc_ids, counts, n, at = _parts(blob)
    ids = np.frombuffer(blob, f"<u{version >> 8}", n, at)
    coded = [encode_ranks(rank_of[ids[k : k + CHUNK]]) for k in range(0, n, CHUNK)]
    return b"".join([_head(1, doc_ids, none, counts), *(c.tobytes() for c, _ in coded), *(d.tobytes() for _, d in coded)])


def decode_file(blob: bytes, by_rank: np.ndarray) -> tuple[np.ndarray, int, np.ndarray, np.ndarray]:
    """doc_ids (the first of them null), how many are null, ids per document, and all ids."""
    _, none, doc_ids, counts, n, at = _parts(blob)
    control = np.frombuffer(blob, "u1", -(-n // 4), at)
    at += len(control)
    ids = np.empty(n, np.uint32)
    for k in range(0, n, CHUNK):
        part = control[k // 4 : (k + CHUNK) // 4]
        data = np.frombuffer(blob, np.uint8, int(_SIZES[part].sum()), at)
        ids[k : k + CHUNK] = by_rank[decode_ranks(part, data, min(CHUNK, n - k))]
        at += len(data)
    return doc_ids, none, counts, ids


def write_token_files(docs: DataFrame, vocabulary: str, folder: str, end_id: int = END_ID, file_bytes: int = FILE_BYTES) -> DataFrame:
    """Write all documents under ``folder`` in ascending doc_id order, null doc_ids first.

    Returns the manifest, materialised: file (ascending with the order), path,
    docs, ids, start (ids before the file), about one row for each
    ``file_bytes`` of text. A null text is empty; rows with equal doc_id follow
    each other in the order of a hash of their texts. An empty table gives no
    files; other columns are not read.
    """
    spark = docs.sparkSession
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("mark"))
    total = docs.select(F.coalesce(F.sum(F.octet_length(text) + 16), F.lit(0))).first()[0]
    parts = max(1, min(-(-total // file_bytes), 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        cache, task, files_done = cache_for(vocabulary), TaskContext.get().partitionId(), 0
        width = np.uint16 if len(cache.ends_word) <= 1 << 16 else np.uint32
        seen, held, size = np.zeros(0, np.int64), [], 0

        def flush() -> pa.RecordBatch:
            nonlocal seen, held, size, files_done
            doc_ids, none, counts, ids = (np.concatenate(v) for v in zip(*held))
            path = f"{folder}/part-{task:06d}-{files_done:06d}.raw"
            files.put(path, plain_file(doc_ids, int(none.sum()), counts, ids))
            out = [[task << 24 | files_done], [path], [len(doc_ids)], [len(ids)], [np.bincount(ids, minlength=1).astype("<u8").tobytes()]]
            held, size, files_done = [], 0, files_done + 1
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.binary()))], ["file", "path", "docs", "ids", "seen"])

        for batch in batches:
            for part in K.byte_slices(batch, "text"):
                got, off = with_end(*cache.encode(part.column("text")), end_id)
                key = part.column("doc_id")
                held.append((pc.fill_null(key, 0).to_numpy(), key.is_null().to_numpy(zero_copy_only=False), np.diff(off), got.astype(width)))
                size += part.column("text").nbytes
                if size >= file_bytes:
                    yield flush()
        if held:
            yield flush()

    order = [F.col("doc_id").asc_nulls_first(), F.col("mark").asc()]
    spread = slim.repartitionByRange(parts, *order).sortWithinPartitions(*order).select("doc_id", "text")
    plain = materialise(arrow_map(spread, write, "file long, path string, docs long, ids long, seen binary"), "plain-files")
    by_rank = _ranks(plain)
    files.put(f"{folder}/{RANKS}", by_rank.astype("<u4").tobytes())
    rank_of = np.zeros(int(by_rank.max(initial=0)) + 1, np.uint32)
    rank_of[by_rank] = np.arange(len(by_rank))
    shared = spark.sparkContext.broadcast(rank_of)

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            paths = [p.removesuffix(".raw") + ".rvb" for p in b.column("path").to_pylist()]
            for source, target in zip(b.column("path").to_pylist(), paths):
                if files.exists(source):  # else an earlier try of this task has done it
                    files.put(target, encode_file(files.get(source), shared.value))
                    files.delete(source)
            yield pa.RecordBatch.from_arrays([b.column("file"), pa.array(paths, pa.string()), b.column("docs"), b.column("ids")], ["file", "path", "docs", "ids"])

    coded = materialise(arrow_map(_spread(plain.select("file", "path", "docs", "ids")), code, "file long, path string, docs long, ids long"), "coded-files")
    # ids before each file: sums of groups of tasks on the driver, running sums inside a group
    group = F.expr("file >> 30")
    first, starts = 0, []
    for r in coded.groupBy(group.alias("part")).agg(F.sum("ids").alias("ids")).orderBy("part").collect():
        starts.append((r["part"], first))
        first += r["ids"]
    begin = spark.createDataFrame(starts, "part long, first long")
    inside = F.sum("ids").over(Window.partitionBy("part").orderBy("file")) - F.col("ids")
    return coded.withColumn("part", group).withColumn("start", inside).join(F.broadcast(begin), "part").select("file", "path", "docs", "ids", (F.col("start") + F.col("first")).alias("start"))


def _ranks(plain: DataFrame) -> np.ndarray:
    """Ids of the corpus by descending frequency (ties to the smaller id), from the counts of all files."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(0, np.int64)
        for b in batches:
            for x in b.column(0):
                seen = np.frombuffer(x.as_buffer(), "<u8").astype(np.int64)
                if len(seen) > len(total):
                    seen, total = total, seen.copy()
                total[: len(seen)] += seen
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], ["id", "n"])

    counts = arrow_map(plain.select("seen"), add, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).toArrow()
    ids, n = counts.column("id").to_numpy(), counts.column("n").to_numpy()
    return ids[np.lexsort((ids, -n))]


def _spread(listed: DataFrame) -> DataFrame:
    return listed.repartition(4 * listed.sparkSession.sparkContext.defaultParallelism, "path")


def read_token_files(manifest: DataFrame, folder: str) -> DataFrame:
    """Documents of the files: doc_id, start, n_tokens, ids_crc32, file (no rows for an empty manifest)."""
    names = ["doc_id", "start", "n_tokens", "ids_crc32", "file"]

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_rank = None
        for b in batches:
            for number, path, start in zip(*(b.column(c).to_pylist() for c in ("file", "path", "start"))):
                by_rank = np.frombuffer(files.get(f"{folder}/{RANKS}"), "<u4") if by_rank is None else by_rank
                doc_ids, none, counts, ids = decode_file(files.get(path), by_rank)
                end = np.cumsum(counts, dtype=np.int64)
                data = memoryview(np.ascontiguousarray(ids, "<u4")).cast("B")
                crc = [zlib.crc32(data[4 * (e - c) : 4 * e]) for c, e in zip(counts.tolist(), end.tolist())]
                cols = [start + end - counts, counts.astype(np.int64), np.array(crc, np.int64), np.full(len(crc), number, np.int64)]
                key = pa.array(doc_ids.astype(np.int64), pa.int64(), mask=np.arange(len(crc)) < none)
                yield pa.RecordBatch.from_arrays([key, *(pa.array(c, pa.int64()) for c in cols)], names)

    return arrow_map(_spread(manifest.select("file", "path", "start")), read, ", ".join(f"{c} long" for c in names))


def token_files(docs: DataFrame, vocabulary: str, **options) -> DataFrame:
    """Write and read back; see :func:`write_token_files`."""
    folder = scratch_path(docs.sparkSession, "token-files")
    return read_token_files(write_token_files(docs, vocabulary, folder, **options), folder)
