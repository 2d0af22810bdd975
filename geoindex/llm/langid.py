"""Language identification: multinomial naive Bayes over hashed character n-grams.

Characters are taken as UTF-8 bytes with ASCII case folded and ASCII
non-letters as blanks; pairs and triples of bytes are hashed into two tables.
The log-probability matrix (n-gram slots x languages) is broadcast, and a batch
is scored by gathering its rows at every byte position and summing by document.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import fold_of
from .worker import arrow_map, grouped_arrow_map

#: slots of each of the two tables; bound on the documents learned from, by language
SLOTS = 1 << 16
TRAIN_DOCS = 4000
#: for the score alone, a document's evidence counts as that of at most so many n-grams, which keeps scores off 0 and 1
EVIDENCE = 40
#: bytes of text whose n-grams are held at once, however long a text is
WINDOW = 1 << 20
UNDETERMINED = "und"
FOLDS, HELD_OUT = 3, 1

_SIMPLE = np.full(256, 32, np.uint8)
_SIMPLE[128:] = np.arange(128, 256)
_SIMPLE[97:123] = np.arange(97, 123)
_SIMPLE[65:91] = np.arange(97, 123)


def _grams(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Slots of pairs and of triples at every byte, and where they end inside the row."""
    x = np.concatenate([_SIMPLE[raw], np.full(2, 32, np.uint8)]).astype(np.uint32)
    pair = x[:-2] << np.uint32(8) | x[1:-1]
    triple = (pair << np.uint32(8) | x[2:]) * np.uint32(2654435761) >> np.uint32(16)
    inside2, inside3 = np.ones(len(raw), bool), np.ones(len(raw), bool)
    ends = offsets[1:][offsets[1:] > offsets[:-1]]
    inside2[ends - 1] = inside3[ends - 1] = False
    inside3[np.maximum(ends - 2, 0)] = False
    blank2 = pair == 0x2020
    return pair, triple, inside2 & ~blank2, inside3 & ~blank2


def train(docs: DataFrame, bound: int = TRAIN_DOCS) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Languages, their log-priors and the log-probabilities (2 * SLOTS x languages).

    Learns from rows with text and lang outside the held-out fold; of a language
    with more than ``bound`` such rows, a hash of doc_id picks about ``bound``.
    """
    known = docs.where((fold_of(F.col("doc_id"), FOLDS) != HELD_OUT) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    sizes = {r["lang"]: r["count"] for r in known.groupBy("lang").count().collect()}
    langs = sorted(sizes)
    if not langs:
        return [], np.zeros(0), np.zeros((2 * SLOTS, 0))
    share = F.create_map(*[F.lit(v) for name in langs for v in (name, int(min(1, bound / sizes[name]) * 1_000_000))])
    picked = known.where(F.pmod(F.xxhash64(F.lit("langid"), "doc_id"), F.lit(1_000_000)) < share[F.col("lang")]).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: dict[str, np.ndarray] = {}
        for batch in batches:
            for part in K.byte_slices(batch, "text"):
                raw, off = K.text_bytes(part.column("text"))
                pair, triple, in2, in3 = _grams(raw, off)
                names = np.array(part.column("lang").to_pylist(), object)
                row = np.repeat(np.arange(len(names)), np.diff(off))
                for name in set(names.tolist()):
                    mine = (names == name)[row]
                    t = totals.setdefault(name, np.zeros(2 * SLOTS, np.int64))
                    t[:SLOTS] += np.bincount(pair[mine & in2], minlength=SLOTS)
                    t[SLOTS:] += np.bincount(triple[mine & in3], minlength=SLOTS)
        yield pa.RecordBatch.from_arrays([pa.array(list(totals), pa.string()), pa.array([t.astype(np.uint32).tobytes() for t in totals.values()], pa.binary())], ["lang", "counts"])

    def add(table: pa.Table) -> pa.Table:
        total = np.zeros(2 * SLOTS, np.int64)
        for x in table.column("counts"):
            total += np.frombuffer(x.as_buffer(), np.uint32)
        return pa.table({"lang": table.column("lang").slice(0, 1), "counts": pa.array([total.tobytes()], pa.binary())})

    few = picked.coalesce(2 * docs.sparkSession.sparkContext.defaultParallelism)
    summed = grouped_arrow_map(arrow_map(few, count, "lang string, counts binary"), ["lang"], add, "lang string, counts binary").collect()
    table = {r["lang"]: np.frombuffer(r["counts"], np.int64) + 0.5 for r in summed}
    langs = [x for x in langs if x in table]
    counts = np.stack([table[x] for x in langs], axis=1)
    logs = np.concatenate([np.log(half / half.sum(axis=0)) for half in (counts[:SLOTS], counts[SLOTS:])])
    prior = np.array([sizes[x] for x in langs], float)
    return langs, np.log(prior / prior.sum()), logs


def _no_letter(col: pa.Array, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    letter = _SIMPLE[raw] != 32
    ascii_ = letter & (raw < 128)
    has = np.zeros(len(offsets) - 1, bool)
    row = np.searchsorted(offsets, np.flatnonzero(ascii_), side="right") - 1
    has[row] = True
    for k in np.flatnonzero(~has & (np.diff(offsets) > 0)).tolist():
        has[k] = any(c.isalpha() for c in col[k].as_py() or "")
    return ~has


def _likelihoods(raw: np.ndarray, off: np.ndarray, logs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per row the log-likelihood of every language and the number of n-grams."""
    rows, langs = len(off) - 1, logs.shape[1]
    total, n = np.zeros((rows, langs)), np.zeros(rows)
    for begin in range(0, len(raw), WINDOW):
        end = min(len(raw), begin + WINDOW)
        reach = min(len(raw), end + 2)
        # two bytes more are seen; n-grams that begin there are the next window's
        pair, triple, in2, in3 = _grams(raw[begin:reach], np.unique(np.clip(off, begin, reach) - begin))
        in2[end - begin :] = in3[end - begin :] = False
        cut = np.clip(off, begin, end) - begin
        for slot, inside, base in ((pair, in2, 0), (triple, in3, SLOTS)):
            at = np.flatnonzero(inside)
            row = np.searchsorted(at, cut)
            n += np.diff(row)
            slots = slot[at].astype(np.int64) + base
            for k in range(langs):
                sums = np.concatenate([[0.0], np.cumsum(logs[:, k][slots], dtype=np.float64)])
                total[:, k] += sums[row[1:]] - sums[row[:-1]]
    return total, n


def identify(docs: DataFrame, model: tuple | None = None) -> DataFrame:
    """Per row: doc_id, held_out, lang_pred, score.

    Texts that are null or have no letter, and all texts if nothing could be
    learned, are ``und`` with score 0. A null doc_id is neither held out nor
    learned from; rows with equal doc_id are predicted each; other columns than
    doc_id, text and lang are not read, and lang is read only to learn.
    """
    langs, prior, logs = model or train(docs)
    shared = docs.sparkSession.sparkContext.broadcast((langs, prior, logs.astype(np.float32)))

    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.byte_slices(batch, "text"):
                names, score = _decide(shared.value, part.column("text"))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held_out"), pa.array(names, pa.string()), pa.array(score)], ["doc_id", "held_out", "lang_pred", "score"])

    held = F.coalesce(fold_of(F.col("doc_id"), FOLDS) == HELD_OUT, F.lit(False)).alias("held_out")
    return arrow_map(docs.select(F.col("doc_id").cast("long"), held, F.col("text").cast("string")), predict, "doc_id long, held_out boolean, lang_pred string, score double")


def _decide(model: tuple, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Language of the largest posterior, and its probability at tempered evidence, of the texts of a slice."""
    langs, prior, logs = model
    raw, off = K.text_bytes(texts)
    names, score = np.full(len(texts), UNDETERMINED, object), np.zeros(len(texts))
    if langs:
        total, n = _likelihoods(raw, off, logs)
        best = (prior + total).argmax(axis=1)
        z = prior + total * np.minimum(1, EVIDENCE / np.maximum(n, 1))[:, None]
        p = np.exp(z - z.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        known = ~_no_letter(texts, raw, off)
        names[known] = np.array(langs, object)[best[known]]
        score[known] = p[np.arange(len(best)), best][known]
    return names, score


def keep_identified(docs: DataFrame, least: float = 0.5) -> DataFrame:
    """The rows whose language is determined with at least ``least`` and does not contradict a declared one with certainty over 0.999.

    Every row is judged alone by its text and lang, so null, repeated and
    clashing ids and other columns do no harm; null and empty texts and those
    without a letter go; an empty table stays empty.
    """
    langs, prior, logs = train(docs)
    shared = docs.sparkSession.sparkContext.broadcast((langs, prior, logs.astype(np.float32)))

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.byte_slices(batch, "text"):
                names, score = _decide(shared.value, part.column("text"))
                declared = np.array(part.column("lang").to_pylist(), object)
                other = (names != declared) & (declared != np.array(None)) & (score > 0.999)
                yield part.filter(pa.array((names != UNDETERMINED) & (score >= least) & ~other))

    return arrow_map(docs, keep)
