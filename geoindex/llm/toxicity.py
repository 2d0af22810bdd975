"""Toxicity by nearest labelled examples under exact TF-IDF cosine.

Vectors span all words and word beginnings that two documents of a bounded
labelled sample have; a weight is (1 + log tf) * idf * relevance frequency (log2
of two plus the term's odds of standing in a toxic document). The sample's
unit vectors form an inverted index cut into blocks of BLOCK examples; for each
feature and block the largest weight is kept. A query first sums these maxima
into an upper bound for every block, then scores blocks exactly,
the highest bounds first and then only those whose bound reaches the k-th best
cosine found, so its neighbours are exact (on 32-bit weights). Their votes are
weighted by cosine, and a logistic curve fitted to a part of the sample that
another index did not know turns the share of toxic votes into a probability.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import fold_of, materialise
from .worker import arrow_map

#: bounds on the labelled documents learned from, by label
TRAIN_TOXIC, TRAIN_CLEAN = 2000, 2500
#: documents of the sample that must hold a term; weight of its odds in the relevance frequency
LEAST_DOCS, RELEVANCE = 2, 0.125
#: bytes of word beginnings
PREFIXES = (4,)
NEIGHBOURS, BLOCK, FIRST_BLOCKS = 15, 128, 4
#: features of at least a DENSE-th of the examples are kept as a matrix; texts scored at once
DENSE, QUERIES = 24, 64
#: weight of the base rate among the votes
PRIOR_VOTES = 0.1
FOLDS, HELD_OUT = 5, 0


def _terms(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash, row) of all words and word beginnings of a slice."""
    words = K.words_of(raw, offsets, K.NON_ALNUM)
    hashes, rows = [words.hash], [words.row]
    for size in PREFIXES:
        h, which = K.prefix_hash(words, size)
        hashes.append(h)
        rows.append(words.row[which])
    return np.concatenate(hashes), np.concatenate(rows)


def _counted(hashes: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (row, hash) in order of rows, with counts."""
    order = np.lexsort((hashes, rows))
    hashes, rows = hashes[order], rows[order]
    new = np.ones(len(hashes), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (rows[1:] != rows[:-1])
    at = np.flatnonzero(new)
    return rows[at], hashes[at], np.diff(np.append(at, len(hashes)))


def labelled_sample(docs: DataFrame, labels: DataFrame, toxic: int = TRAIN_TOXIC, clean: int = TRAIN_CLEAN, one_of_copies: bool = True) -> tuple[DataFrame, dict[int, float]]:
    """About ``toxic`` and ``clean`` labelled documents outside the held-out fold with their terms, and each label's sampled share.

    Near copies mostly share their smallest shingle hash: with ``one_of_copies``
    the sample takes one document for each such hash and label, as more would
    make the rare words of a copied text look telling.
    """
    usable = labels.where((fold_of(F.col("doc_id"), FOLDS) != HELD_OUT) & F.col("toxic").isin(0, 1)).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    sizes = {r["toxic"]: r["count"] for r in usable.groupBy("toxic").count().collect()}
    share = {0: min(1.0, clean / max(1, sizes.get(0, 0))), 1: min(1.0, toxic / max(1, sizes.get(1, 0)))}
    limit = F.when(F.col("toxic") == 1, F.lit(share[1])).otherwise(F.lit(share[0]))
    picked = usable.where(F.pmod(F.xxhash64(F.lit("toxicity"), "doc_id"), F.lit(1_000_000)) < limit * 1_000_000)
    texts = docs.where("text IS NOT NULL").select(F.col("doc_id").cast("long"), F.col("text").cast("string")).join(F.broadcast(picked), "doc_id")

    def terms(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.byte_slices(batch, "text"):
                raw, off = K.text_bytes(part.column("text"))
                rows, hashes, counts = _counted(*_terms(raw, off))
                value, at = K.shingles_of(K.words_of(raw, off, K.NON_ALNUM), part.num_rows, 3)
                mark = np.append(value, np.uint64(0))[np.where(np.diff(at) > 0, at[:-1], len(value))]
                ends = pa.array(np.concatenate([[0], np.cumsum(np.bincount(rows, minlength=part.num_rows))]), pa.int32())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("toxic"), pa.ListArray.from_arrays(ends, pa.array(hashes.view(np.int64))), pa.ListArray.from_arrays(ends, pa.array(counts.astype(np.int32))), pa.array(mark.view(np.int64))], ["doc_id", "toxic", "terms", "counts", "mark"])

    found = materialise(arrow_map(texts, terms, "doc_id long, toxic int, terms array<long>, counts array<int>, mark long"), "labelled")
    if one_of_copies:
        kept = found.groupBy("toxic", "mark").agg(F.min("doc_id").alias("doc_id"))
        found = materialise(found.join(F.broadcast(kept), ["toxic", "mark", "doc_id"], "left_semi"), "examples")
    return found, share


class Examples(NamedTuple):
    """Labelled documents and their term counts: entry e says that example row[e] holds term[e] count[e] times."""

    ids: np.ndarray
    toxic: np.ndarray
    row: np.ndarray
    term: np.ndarray
    count: np.ndarray

    def only(self, keep: np.ndarray) -> Examples:
        place = np.cumsum(keep) - 1
        mine = keep[self.row]
        return Examples(self.ids[keep], self.toxic[keep], place[self.row[mine]].astype(np.int32), self.term[mine], self.count[mine])


class BlockMaxIndex:
    """Unit vectors of the examples over all their shared terms, in blocks of BLOCK examples.

    Features that fewer than a DENSE-th of the examples have are postings:
    ``first[f] : first[f + 1]`` are the entries of feature f, one for each block
    it occurs in, with the block, the largest weight and the place of the
    postings; an entry's postings end where the next one's begin. The few
    frequent features are rows of a matrix (``column[f]`` of it, else -1), again
    with the largest weight of every block beside it.
    """

    def __init__(self, examples: Examples, share: dict[int, float]):
        n = len(examples.ids)
        self.vote_of = {label: 1 / share[label] for label in share}
        # every term that two examples have is a feature
        terms, cols, df = np.unique(examples.term, return_inverse=True, return_counts=True)
        bad = np.bincount(cols, weights=examples.toxic[examples.row] == 1, minlength=len(terms))
        shared = df >= LEAST_DOCS
        self.features = terms[shared]
        all_bad, all_good = max(1, int((examples.toxic == 1).sum())), max(1, int((examples.toxic != 1).sum()))
        odds = (bad / all_bad) / (np.maximum(1, df - bad) / all_good)
        self.idf = (np.log((n + 1) / df) * (np.log2(2 + RELEVANCE * odds) - 0.95))[shared]
        mine = shared[cols]
        rows, cols, counts = examples.row[mine], (np.cumsum(shared) - 1)[cols[mine]], examples.count[mine]
        weight = (1 + np.log(counts)) * self.idf[cols]
        norm = np.sqrt(np.bincount(rows, weights=weight**2, minlength=n))
        weight = weight / norm[rows] if len(rows) else weight
        # like examples side by side make tight blocks: by label and heaviest feature
        heaviest = np.full(n, -1)
        by_weight = np.argsort(weight, kind="stable")
        heaviest[rows[by_weight]] = cols[by_weight]
        order = np.lexsort((examples.ids, heaviest, examples.toxic))
        place = np.empty(n, np.int64)
        place[order] = np.arange(n)
        self.ids, self.toxic = examples.ids[order], examples.toxic[order]
        self.vote = np.array([self.vote_of[int(x)] for x in self.toxic], float)
        rows, weight = place[rows], weight.astype(np.float32)
        self.blocks = max(1, -(-n // BLOCK))
        frequent = np.flatnonzero(df[shared] * DENSE >= n)
        self.column = np.full(len(self.features), -1, np.int32)
        self.column[frequent] = np.arange(len(frequent))
        self.dense = np.zeros((len(frequent), self.blocks * BLOCK), np.float32)
        often = self.column[cols] >= 0
        self.dense[self.column[cols[often]], rows[often]] = weight[often]
        self.dense_most = self.dense.reshape(len(frequent), self.blocks, BLOCK).max(axis=2)
        rows, cols, weight = rows[~often], cols[~often], weight[~often]
        order = np.lexsort((rows, cols))
        rows, cols, weight = rows[order], cols[order], weight[order]
        block = rows // BLOCK
        new = np.ones(len(rows), bool)
        new[1:] = (cols[1:] != cols[:-1]) | (block[1:] != block[:-1])
        at = np.flatnonzero(new)
        self.rows, self.weights = (rows % BLOCK).astype(np.uint8), weight
        self.begin = np.append(at, len(rows)).astype(np.int32)
        self.block = block[at].astype(np.int32)
        self.most = np.maximum.reduceat(weight, at) if len(at) else weight
        self.first = np.searchsorted(cols[at], np.arange(len(self.features) + 1)).astype(np.int32)
        self.base = float((self.vote * (self.toxic == 1)).sum() / (self.vote.sum() + 1)) if n else 0.0
        self.slope, self.shift = 1.0, 0.0

    def nearest(self, query: np.ndarray, col: np.ndarray, weight: np.ndarray, queries: int, k: int = NEIGHBOURS) -> list[tuple[np.ndarray, np.ndarray]]:
        """Exact k nearest examples with a positive cosine (ties to the smaller place) of each of ``queries`` unit vectors, given as entries (query, col, weight).

        Every query scores its blocks of the highest bounds first; then all
        others whose bound is not below its k-th best cosine so far.
        """
        frequent = self.column[col] >= 0
        dense = np.zeros((queries, len(self.dense)), np.float32)
        dense[query[frequent], self.column[col[frequent]]] = weight[frequent]
        query, col, weight = query[~frequent], col[~frequent], weight[~frequent]
        lo = self.first[col].astype(np.int64)
        n = self.first[col + 1] - lo
        entry = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        query, weight, block = np.repeat(query, n), np.repeat(weight, n).astype(np.float32), self.block[entry].astype(np.int64)
        bound = dense @ self.dense_most
        bound += np.bincount(query * self.blocks + block, weights=weight * self.most[entry], minlength=bound.size).reshape(bound.shape)
        bound *= np.float32(1 + 1e-5)  # above the rounding of 32-bit sums
        got = np.zeros((queries, self.blocks, BLOCK), np.float32)
        flat = got.reshape(-1)

        def fill(wanted: np.ndarray) -> None:
            for b in np.flatnonzero(wanted.any(axis=0)).tolist():
                q = np.flatnonzero(wanted[:, b])
                got[q, b] = dense[q] @ self.dense[:, b * BLOCK : (b + 1) * BLOCK]
            mine = np.flatnonzero(wanted[query, block])
            e = entry[mine]
            lo = self.begin[e].astype(np.int64)
            n = self.begin[e + 1] - lo
            at = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            np.add.at(flat, np.repeat((query[mine] * self.blocks + block[mine]) * BLOCK, n) + self.rows[at], np.repeat(weight[mine], n) * self.weights[at])

        early = np.argsort(-bound, axis=1, kind="stable")[:, :FIRST_BLOCKS]
        wanted = np.zeros(bound.shape, bool)
        np.put_along_axis(wanted, early, True, axis=1)
        fill(wanted & (bound > 0))
        first = np.take_along_axis(got, early[:, :, None], axis=1).reshape(queries, -1)
        least = -np.partition(-first, k - 1, axis=1)[:, k - 1] if first.shape[1] >= k else np.zeros(queries, np.float32)
        fill(~wanted & (bound > 0) & (bound >= least[:, None]))
        whole = got.reshape(queries, -1)
        edge = -np.partition(-whole, k - 1, axis=1)[:, k - 1] if whole.shape[1] >= k else np.zeros(queries, np.float32)
        out = []
        for r in range(queries):
            row = np.flatnonzero((whole[r] >= edge[r]) & (whole[r] > 0))
            top = np.lexsort((row, -whole[r, row]))[:k]
            out.append((row[top], whole[r, row[top]].astype(float)))
        return out

    def score(self, hashes: np.ndarray, rows: np.ndarray) -> Iterator[tuple[int, float, list[int]]]:
        """(row, calibrated share of toxic votes, nearest examples) of the rows that hold a feature, from (term, row) occurrences."""
        row, col, count = self._entries(hashes, rows)
        at = np.flatnonzero(np.diff(row, prepend=-1))
        weight = (1 + np.log(count)) * self.idf[col]
        for a in range(0, len(at), QUERIES):
            lo, hi = at[a], at[a + QUERIES] if a + QUERIES < len(at) else len(row)
            each = np.searchsorted(at[a : a + QUERIES], np.arange(lo, hi), side="right") - 1
            w = weight[lo:hi]
            w = w / np.sqrt(np.bincount(each, weights=w**2))[each]
            found = self.nearest(each, col[lo:hi], w, int(each[-1]) + 1)
            for r, (near, cosine) in zip(row[at[a : a + QUERIES]].tolist(), found):
                votes = cosine * self.vote[near]
                prior = PRIOR_VOTES * (self.vote[near].mean() if len(near) else 1.0)
                raw = float((votes * (self.toxic[near] == 1)).sum() + prior * self.base) / float(votes.sum() + prior)
                yield r, self.calibrated(raw), self.ids[near[:3]].tolist()

    def _entries(self, hashes: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, feature, count) in order, of the occurrences that are features."""
        if not len(self.features) or not len(hashes):
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        coded = pa.array(hashes).dictionary_encode()
        terms = coded.dictionary.to_numpy()
        at = np.minimum(np.searchsorted(self.features, terms), len(self.features) - 1)
        feature = np.where(self.features[at] == terms, at, -1)[coded.indices.to_numpy()]
        is_ = feature >= 0
        key, count = np.unique(rows[is_] * len(self.features) + feature[is_], return_counts=True)
        return key // len(self.features), key % len(self.features), count

    def calibrated(self, raw: float) -> float:
        raw = min(max(raw, 1e-6), 1 - 1e-6)
        return 1 / (1 + math.exp(-(self.slope * math.log(raw / (1 - raw)) + self.shift)))


def logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, rounds: int = 25) -> tuple[float, float]:
    """Slope and shift of P(y) = sigmoid(slope * x + shift) by Newton's method, held near (1, 0) by one example's worth of weight each."""
    t = np.array([1.0, 0.0])
    z = np.stack([x, np.ones(len(x))])
    weight = weight * len(weight) / weight.sum()
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(t @ z, -30, 30)))
        gradient = z @ (weight * (p - y)) + (t - [1.0, 0.0])
        t = t - np.linalg.solve((z * (weight * p * (1 - p))) @ z.T + np.eye(2), gradient)
    return (float(max(t[0], 0.1)), float(t[1])) if np.isfinite(t).all() else (1.0, 0.0)


def learn(docs: DataFrame, labels: DataFrame, **bounds) -> BlockMaxIndex | None:
    """The index over the labelled sample; None if there are no labelled documents.

    A quarter of the sample is scored by an index of the rest; the logistic
    curve through these scores calibrates those of the whole index.
    """
    sample, share = labelled_sample(docs, labels, **bounds)
    known = sample.select("doc_id", "toxic").dropDuplicates(["doc_id"]).orderBy("doc_id").toArrow()
    if not known.num_rows:
        return None
    ids, toxic = known.column("doc_id").to_numpy(), known.column("toxic").to_numpy()
    flat = sample.select("doc_id", F.explode(F.arrays_zip("terms", "counts")).alias("t")).select("doc_id", F.col("t.terms").alias("term"), F.col("t.counts").alias("n"))
    common = flat.select("term").groupBy("term").count().where(F.col("count") >= LEAST_DOCS).select("term")
    hits = flat.join(common, "term", "left_semi").groupBy("doc_id", "term").agg(F.sum("n").cast("int").alias("n")).orderBy("doc_id", "term").toArrow()
    examples = Examples(ids, toxic, np.searchsorted(ids, hits.column("doc_id").to_numpy()).astype(np.int32), hits.column("term").to_numpy().view(np.uint64), hits.column("n").to_numpy())
    del hits
    index = BlockMaxIndex(examples, share)
    aside = (K.mix64(ids.astype(np.uint64) + np.uint64(17)) & np.uint64(3)) == 0
    if len(np.unique(toxic[aside])) == len(np.unique(toxic[~aside])) == 2:
        trial, test = BlockMaxIndex(examples.only(~aside), share), examples.only(aside)
        raw = np.full(len(test.ids), trial.base)
        for r, score, _ in trial.score(np.repeat(test.term, test.count), np.repeat(test.row.astype(np.int64), test.count)):
            raw[r] = score
        raw = np.clip(raw, 1e-6, 1 - 1e-6)
        index.slope, index.shift = logistic(np.log(raw / (1 - raw)), (test.toxic == 1).astype(float), np.array([trial.vote_of[int(x)] for x in test.toxic]))
    return index


def _judge(model: BlockMaxIndex | None, texts: pa.Array) -> tuple[np.ndarray, list[list[int]]]:
    """Scores and evidence of the texts of a slice."""
    scores, evidence = np.full(len(texts), model.calibrated(model.base) if model else 0.0), [[] for _ in range(len(texts))]
    if model:
        for r, score, near in model.score(*_terms(*K.text_bytes(texts))):
            scores[r], evidence[r] = score, near
    return scores, evidence


def score_toxicity(docs: DataFrame, labels: DataFrame, **bounds) -> DataFrame:
    """Per row: doc_id, held_out, score, predicted, evidence (ids of the nearest labelled documents).

    A text without features (null and empty ones too) scores the base rate;
    without labels every score is 0. A null doc_id is not held out
    and not learned from; rows with equal doc_id are scored each. Of ``labels``
    only doc_id and toxic are read, of ``docs`` doc_id and text.
    """
    index = docs.sparkSession.sparkContext.broadcast(learn(docs, labels, **bounds))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.byte_slices(batch, "text"):
                scores, evidence = _judge(index.value, part.column("text"))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held_out"), pa.array(scores), pa.array((scores >= 0.5).astype(np.int32)), pa.array(evidence, pa.list_(pa.int64()))], ["doc_id", "held_out", "score", "predicted", "evidence"])

    held = F.coalesce(fold_of(F.col("doc_id"), FOLDS) == HELD_OUT, F.lit(False)).alias("held_out")
    return arrow_map(docs.select(F.col("doc_id").cast("long"), held, F.col("text").cast("string")), score, "doc_id long, held_out boolean, score double, predicted int, evidence array<long>")


def keep_clean(docs: DataFrame, labels: DataFrame, **bounds) -> DataFrame:
    """The rows whose text is not predicted toxic.

    Every row is judged alone by its text, so null, repeated and clashing ids
    and other columns do no harm; null and empty texts stay; an empty table
    stays empty.
    """
    index = docs.sparkSession.sparkContext.broadcast(learn(docs, labels, **bounds))

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.byte_slices(batch, "text"):
                yield part.filter(pa.array(_judge(index.value, part.column("text"))[0] < 0.5))

    return arrow_map(docs, keep)
