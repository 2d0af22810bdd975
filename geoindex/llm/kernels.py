"""Numpy kernels over the UTF-8 bytes of whole Arrow batches.

Every text operator that runs in Python works on the concatenated bytes of a
batch, so its cost is a few vector passes per batch and no Python object is
made per word.  Batches are re-cut by bytes (:func:`byte_slices`), which bounds
memory whatever the length of a single text.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

#: bytes of text that one slice may hold (a longer single text is a slice of its own)
SLICE_BYTES = 1 << 19

_MULT = np.uint64(0x9E3779B97F4A7C15)
_ODD = np.uint64(0xD1342543DE82EF95)
#: words of more bytes are hashed one by one
LONG_WORD = 32


class Words(NamedTuple):
    """Words of a slice in text order: byte spans, owning row, 64-bit hash, and the case-folded bytes they stand in."""

    start: np.ndarray
    end: np.ndarray
    row: np.ndarray
    hash: np.ndarray
    folded: np.ndarray


def mix64(x: np.ndarray) -> np.ndarray:
    """Finalise 64-bit values so that all bits depend on all input bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def byte_slices(batch: pa.RecordBatch, text_col: str, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows of about ``limit`` text bytes."""
    n = batch.num_rows
    if not n:
        return
    lengths = pc.fill_null(pc.binary_length(batch.column(text_col)), 0).to_numpy(zero_copy_only=False)
    ends = np.cumsum(lengths, dtype=np.int64)
    at = 0
    while at < n:
        before = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, before + limit, side="right")))
        yield batch.slice(at, to - at)
        at = to


def text_bytes(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all rows (null: none) and the n+1 row offsets into them."""
    col = pc.fill_null(col, "") if col.null_count else col
    col = col.cast(pa.large_string())
    _, off, data = col.buffers()
    offsets = np.frombuffer(off, dtype=np.int64)[col.offset : col.offset + len(col) + 1]
    raw = np.frombuffer(data, dtype=np.uint8)[offsets[0] : offsets[-1]] if data is not None and len(col) else np.zeros(0, np.uint8)
    return raw, offsets - (offsets[0] if len(offsets) else 0)


def table_of(separators: str | bytes) -> np.ndarray:
    """256 flags: which bytes part words."""
    table = np.zeros(256, bool)
    table[np.frombuffer(separators if isinstance(separators, bytes) else separators.encode("latin1"), np.uint8)] = True
    return table


#: bytes 0x20 and 0x09-0x0D
BLANKS = table_of(bytes([0x20, *range(0x09, 0x0E)]))
#: every ASCII byte that is no letter or digit
NON_ALNUM = table_of(bytes(b for b in range(128) if not chr(b).isalnum()))
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32

#: the first k bytes of a little-endian 64-bit value
_FIRST = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)


def lower_ascii(raw: np.ndarray) -> np.ndarray:
    return _LOWER[raw]


def spans_of(raw: np.ndarray, offsets: np.ndarray, separators: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of non-separator bytes inside each row."""
    n = len(raw)
    keep = ~separators[raw]
    begin = keep.copy()
    begin[1:] &= ~keep[:-1]
    stop = keep.copy()
    stop[:-1] &= ~keep[1:]
    inner = offsets[1:-1]
    inner = inner[(inner > 0) & (inner < n)]
    begin[inner] = keep[inner]
    stop[inner - 1] = keep[inner - 1]
    return np.flatnonzero(begin), np.flatnonzero(stop) + 1


def _eight(folded: np.ndarray) -> np.ndarray:
    """The eight bytes from every position on as one value (nothing is copied but the padding)."""
    return np.ndarray(len(folded) + 1, "<u8", np.concatenate([folded, np.zeros(8, np.uint8)]), strides=(1,))


def hash_spans(folded: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte spans: eight bytes at a time through a mixer that is not linear; long spans by xxh3."""
    size = end - start
    at8 = _eight(folded)
    out = mix64((at8[start] & _FIRST[np.minimum(size, 8)]) * _ODD + size.astype(np.uint64) * _MULT)
    more = np.flatnonzero((size > 8) & (size <= LONG_WORD))
    for k in range(8, LONG_WORD, 8):
        more = more[size[more] > k]
        if not len(more):
            break
        out[more] = mix64((out[more] ^ (at8[start[more] + k] & _FIRST[np.minimum(size[more] - k, 8)])) * _ODD)
    view = memoryview(folded)
    for k in np.flatnonzero(size > LONG_WORD).tolist():
        out[k] = xxhash.xxh3_64_intdigest(view[start[k] : end[k]])
    return out


def words_of(raw: np.ndarray, offsets: np.ndarray, separators: np.ndarray) -> Words:
    """Words of each row, hashed with ASCII case folded."""
    start, end = spans_of(raw, offsets, separators)
    folded = _LOWER[raw]
    return Words(start, end, np.searchsorted(offsets, start, side="right") - 1, hash_spans(folded, start, end), folded)


def prefix_hash(words: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of the first ``size`` bytes (at most eight) of the words that are longer, and which words these are."""
    which = np.flatnonzero(words.end - words.start > size)
    value = _eight(words.folded)[words.start[which]] & _FIRST[size]
    return mix64(value * _ODD + np.uint64((size + 1_000_003) * int(_MULT) % (1 << 64))), which


def shingles_of(words: Words, rows: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each row, laid end to end, and the n+1 offsets.

    A row with fewer than ``width`` words has its whole word sequence as its one
    shingle; a row without words has none.
    """
    count = np.bincount(words.row, minlength=rows).astype(np.int64)
    first = np.concatenate([[0], np.cumsum(count)])
    total = len(words.hash)
    value, owner = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    if total >= width:
        acc = np.zeros(total - width + 1, np.uint64)
        for k in range(width):
            acc = mix64(acc * _ODD + words.hash[k : total - width + 1 + k])
        inside = words.row[: total - width + 1] == words.row[width - 1 :]
        value, owner = acc[inside], words.row[: total - width + 1][inside]
    short = np.flatnonzero((count > 0) & (count < width))
    if len(short):
        made = np.zeros(len(short), np.uint64)
        for k in range(width - 1):
            has = count[short] > k
            made[has] = mix64(made[has] * _ODD + words.hash[first[short[has]] + k])
        made = mix64(made + count[short].astype(np.uint64) * _MULT)
        value, owner = np.concatenate([value, made]), np.concatenate([owner, short])
    order = np.lexsort((value, owner))
    value, owner = value[order], owner[order]
    if len(value):
        new = np.ones(len(value), bool)
        new[1:] = (value[1:] != value[:-1]) | (owner[1:] != owner[:-1])
        value, owner = value[new], owner[new]
    return value, np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=rows))]).astype(np.int64)
