"""Best-fit packing of token sequences planned over the histogram of lengths.

The planner sees how many pieces there are of each length (at most ``capacity``
numbers), runs best-fit decreasing over the counts, and gives every length a
list of runs of slots. Documents take the planned slots by their rank within
their length, so no document list ever reaches the driver.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import grouped_rank, materialise
from .tokens import cache_for, with_end
from .worker import arrow_map, grouped_arrow_map

END_ID = 1
CAPACITY = 4096
#: places of a mix that are packed together
WINDOW = 1 << 14
_PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces_of(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, end_id: int = END_ID, place: str | None = None) -> DataFrame:
    """Token pieces of at most ``capacity`` ids: (doc_id, piece, start, length, ids_crc32), and the column ``place`` of their documents if one is named.

    Null and empty texts are one piece holding only the end id; a null doc_id
    stays null; repeated rows each give their own pieces; other columns are not
    read.
    """

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = cache_for(vocabulary)
        for batch in batches:
            for part in K.byte_slices(batch, "text"):
                ids, off = with_end(*cache.encode(part.column("text")), end_id)
                yield _piece_rows(part.column("doc_id"), ids, off, capacity, part.column(place) if place else None)

    extra = [F.col(place).cast("long").alias(place)] if place else []
    return arrow_map(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"), *extra), cut, _PIECES + (", place long" if place else ""))


def _piece_rows(doc_ids: pa.Array, ids: np.ndarray, off: np.ndarray, capacity: int, place: pa.Array | None = None) -> pa.RecordBatch:
    size = np.diff(off)
    count = -(-size // capacity)
    row = np.repeat(np.arange(len(size)), count)
    piece = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
    start = piece * capacity
    length = np.minimum(size[row] - start, capacity)
    data = memoryview(np.ascontiguousarray(ids, "<u4")).cast("B")
    begin = 4 * (off[:-1][row] + start)
    crc = [zlib.crc32(data[a:b]) for a, b in zip(begin.tolist(), (begin + 4 * length).tolist())]
    cols, names = [doc_ids.take(pa.array(row)), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())], ["doc_id", "piece", "start", "length", "ids_crc32"]
    if place is not None:
        cols, names = [*cols, place.take(pa.array(row))], [*names, "place"]
    return pa.RecordBatch.from_arrays(cols, names)


def plan_best_fit(histogram: dict[int, int], capacity: int = CAPACITY) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Best-fit decreasing over counts.

    Returns runs (length, first rank, count, first sequence, offset), where rank
    r of a length sits in sequence ``first sequence + r - first rank``, and the
    number of sequences. Sequences with equal room are kept as ranges, so the
    work depends on the lengths, not on the number of pieces.
    """
    runs: list[tuple[int, int, int, int, int]] = []
    rooms: list[int] = []
    open_: dict[int, list[tuple[int, int]]] = {}
    sequences = 0

    def offer(room: int, first: int, count: int) -> None:
        if not count or not room:
            return
        if room not in open_:
            open_[room] = []
            insort(rooms, room)
        open_[room].append((first, count))

    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        if not 0 < length <= capacity:
            raise ValueError(f"length {length} is outside 1..{capacity}")
        while left:
            at = bisect_left(rooms, length)
            if at == len(rooms):
                each = capacity // length
                full, extra = divmod(left, each)
                for layer in range(each):
                    n = full + (layer < extra)
                    if n:
                        runs.append((length, rank, n, sequences, layer * length))
                        rank += n
                offer(capacity - each * length, sequences, full)
                if extra:
                    offer(capacity - extra * length, sequences + full, 1)
                sequences += full + (extra > 0)
                left = 0
                continue
            room = rooms[at]
            first, count = open_[room].pop()
            if not open_[room]:
                del open_[room], rooms[at]
            n = min(left, count)
            runs.append((length, rank, n, first, capacity - room))
            offer(room, first + n, count - n)
            offer(room - length, first, n)
            left, rank = left - n, rank + n
    return runs, sequences


def best_fit_pack(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """Pack all documents: the pieces with (sequence_id, offset); see :func:`pieces_of` for odd rows.

    An empty table gives an empty result. Pieces of one length are
    interchangeable, ties included: the hash order of (doc_id, piece, crc) picks
    the slot.
    """
    pieces = materialise(pieces_of(docs, vocabulary, capacity, end_id), "pieces")
    ranked, sizes = grouped_rank(pieces, ["length"], ["doc_id", "piece", "ids_crc32"], "pack")
    runs, _ = plan_best_fit({k[0]: n for k, n in sizes.items()}, capacity)
    table = np.array(sorted(runs), np.int64).reshape(-1, 5)
    key = (table[:, 0] << 44) + table[:, 1]

    def seat(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols = [b.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
            sequence, offset = _slots(table, key, *(b.column(c).to_numpy() for c in ("length", "rank")))
            yield pa.RecordBatch.from_arrays([*cols, pa.array(sequence), pa.array(offset)], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return arrow_map(ranked, seat, f"{_PIECES}, sequence_id long, offset long")


def _slots(table: np.ndarray, key: np.ndarray, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sequence and offset of the piece of each rank within its length."""
    run = table[np.searchsorted(key, (length << 44) + rank, side="right") - 1]
    return run[:, 3] + rank - run[:, 1], run[:, 4]


def pack_in_order(docs: DataFrame, vocabulary: str, place: str, capacity: int = CAPACITY, end_id: int = END_ID, window: int = WINDOW) -> DataFrame:
    """Pack documents so that the sequences follow the column ``place``; columns as of :func:`best_fit_pack`.

    Every ``window`` places are packed on their own by best-fit decreasing, in a
    task each, and sequences are numbered window by window and by the mean place
    of their ids within one. Each window may leave its last sequences part empty.
    Null places come first.
    """
    pieces = pieces_of(docs, vocabulary, capacity, end_id, place)
    schema = f"{_PIECES}, sequence_id long, offset long, _window long"

    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by([(c, "ascending") for c in ("place", "doc_id", "piece", "ids_crc32")])
        length = group.column("length").to_numpy()
        sizes, inverse, counts = np.unique(length, return_inverse=True, return_counts=True)
        order = np.argsort(inverse, kind="stable")
        rank = np.empty(len(length), np.int64)
        rank[order] = np.arange(len(length)) - np.repeat(np.cumsum(counts) - counts, counts)
        runs, sequences = plan_best_fit(dict(zip(sizes.tolist(), counts.tolist())), capacity)
        table = np.array(sorted(runs), np.int64).reshape(-1, 5)
        sequence, offset = _slots(table, (table[:, 0] << 44) + table[:, 1], length, rank)
        at = group.column("place").to_numpy().astype(float)
        mean = np.bincount(sequence, at * length, sequences) / np.bincount(sequence, length, sequences)
        number = np.empty(sequences, np.int64)
        number[np.argsort(mean, kind="stable")] = np.arange(sequences)
        return group.drop_columns(["place", "_window"]).append_column("sequence_id", pa.array(number[sequence])).append_column("offset", pa.array(offset)).append_column("_window", group.column("_window"))

    windows = pieces.withColumn("place", F.coalesce("place", F.lit(-1))).withColumn("_window", F.expr(f"CAST(floor(place / {window}) AS long)"))
    packed = materialise(grouped_arrow_map(windows, ["_window"], run, schema), "packed")
    first, starts = 0, []
    for r in packed.groupBy("_window").agg((F.max("sequence_id") + 1).alias("n")).orderBy("_window").collect():
        starts.append((r["_window"], first))
        first += r["n"]
    before = packed.sparkSession.createDataFrame(starts, "_window long, _first long")
    joined = packed.join(F.broadcast(before), "_window")
    return joined.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("sequence_id") + F.col("_first")).alias("sequence_id"), "offset")
