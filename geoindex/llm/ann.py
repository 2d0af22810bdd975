"""Approximate nearest neighbours: a hierarchical k-means tree searched best bin first.

The tree is fitted on a bounded sample and broadcast; every row is dealt to a
leaf. A query walks the tree through a priority queue of centroid distances and
so gets the leaves in the order in which it would open them. For a bounded set
of calibration queries the true neighbours are found by brute force over all
rows; the number of leaves to open is widened until these queries reach the
wanted recall. Leaves are searched exactly, in double precision; other leaves
are not searched by a query.

Leaves are opened in rounds, each reaching WIDER times as far as the one before,
and neighbouring leaves share a block. A query takes the distance of its k-th
best along, and a block gives back only what may still be among its k best: a
round gives about WIDER * k rows of a query, however many leaves it opens.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import discard, materialise
from .worker import arrow_map, grouped_arrow_map

#: bounds: sample rows the tree is fitted on, calibration queries
SAMPLE, CALIBRATION = 20_000, 256
#: bytes of the vectors of a block at most, blocks wanted, rows of a smaller table's block, distances held at once
BLOCK_BYTES, BLOCKS, BLOCK_ROWS, HELD = 16 << 20, 32, 1024, 1 << 21
#: leaves a query opens in the first round, and by how much each later round reaches further
FIRST, WIDER = 16, 8
#: rows of a leaf (as far as the sample goes: a leaf holds LEAF_SAMPLE rows of it at least)
BRANCHES, LEAF_ROWS, LEAF_SAMPLE = 8, 100, 8
NEIGHBOURS, RECALL = 10, 0.95
_RESULT = "query_id long, rank int, vec_id long, score double, leaves int, all_leaves int, recall double"


def usable(vectors: DataFrame, size: int) -> DataFrame:
    """One row per vec_id with a usable vector of ``size`` doubles; of several the smallest vector."""
    v = F.col("embedding").cast("array<double>")
    good = (F.size(v) == size) & F.coalesce(F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))), F.lit(False)) & F.exists(v, lambda x: x != 0)
    return vectors.where(F.col("vec_id").isNotNull() & v.isNotNull() & good).select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).groupBy("vec_id").agg(F.min("v").alias("v"))


def vector_size(vectors: DataFrame) -> int:
    """The most frequent length of the vectors (the smaller of two equally frequent)."""
    best = vectors.where("embedding IS NOT NULL").groupBy(F.size("embedding").alias("d")).count().orderBy(F.desc("count"), "d").first()
    return best["d"] if best else 0


def matrix(col: pa.Array, size: int) -> np.ndarray:
    return col.flatten().to_numpy(zero_copy_only=False).reshape(-1, size)


def _squares(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.maximum((x * x).sum(1)[:, None] - 2 * x @ y.T + (y * y).sum(1), 0)


class KMeansTree:
    """Centroids of all nodes; ``kids`` of inner nodes, ``leaf`` number of leaves (-1 for inner nodes)."""

    def __init__(self, points: np.ndarray, leaf_rows: int, seed: int = 7):
        self.rng = np.random.default_rng(seed)
        self.centres, self.kids, self.leaf, self.leaves = [points.mean(0)], [[]], [-1], 0
        stack = [(0, points)]
        while stack:
            node, own = stack.pop()
            split = self._split(own) if len(own) > leaf_rows else None
            if split is None:
                self.leaf[node] = self.leaves
                self.leaves += 1
                continue
            for centre, part in split:
                self.kids[node].append(len(self.centres))
                stack.append((len(self.centres), part))
                self.centres.append(centre)
                self.kids.append([])
                self.leaf.append(-1)
        self.centres = np.array(self.centres)
        self.kids = [np.array(k, np.int64) for k in self.kids]

    def _split(self, x: np.ndarray, rounds: int = 12):
        centres = np.unique(x[self.rng.choice(len(x), BRANCHES, replace=False)], axis=0)
        for _ in range(rounds):
            near = _squares(x, centres).argmin(1)
            centres = np.stack([x[near == k].mean(0) for k in range(len(centres)) if (near == k).any()])
        near = _squares(x, centres).argmin(1)
        parts = [(centres[k], x[near == k]) for k in range(len(centres)) if (near == k).any()]
        return parts if len(parts) > 1 else None

    def assign(self, x: np.ndarray) -> np.ndarray:
        """Leaf of every row, by the nearest child at every node."""
        out, stack = np.empty(len(x), np.int64), [(0, np.arange(len(x)))]
        while stack:
            node, rows = stack.pop()
            if self.leaf[node] >= 0:
                out[rows] = self.leaf[node]
                continue
            near = _squares(x[rows], self.centres[self.kids[node]]).argmin(1)
            stack += [(kid, rows[near == k]) for k, kid in enumerate(self.kids[node].tolist()) if (near == k).any()]
        return out

    def paths(self) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
        """Parent of every node, the nodes of every depth below the root, and the node of every leaf."""
        parent, node, level, levels = np.zeros(len(self.kids), np.int64), np.empty(self.leaves, np.int64), [0], []
        for n, own in enumerate(self.kids):
            parent[own] = n
            if self.leaf[n] >= 0:
                node[self.leaf[n]] = n
        while level := [kid for n in level for kid in self.kids[n].tolist()]:
            levels.append(np.array(level))
        return parent, levels, node

    def best_bins(self, q: np.ndarray, counts: np.ndarray, most: int, least_rows: int) -> Iterator[np.ndarray]:
        """Each query's leaves in best-bin-first order: ``most`` of them, and more until they hold ``least_rows`` rows.

        A queue of nodes gets to a leaf when it gets to the farthest node on the
        way there, so that node's distance is the leaf's place (the leaf's own breaks ties).
        """
        parent, levels, node = self.paths()
        for x in q:
            own = ((self.centres - x) ** 2).sum(1)
            own[0] = 0
            way = own.copy()
            for level in levels:
                way[level] = np.maximum(way[level], way[parent[level]])
            order = np.lexsort((own[node], way[node]))
            yield order[: max(most, int(np.searchsorted(np.cumsum(counts[order]), least_rows)) + 1)]


def nearest_rows(q_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, x: np.ndarray, k: int, approx: np.ndarray | None = None, bound: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query, row, distance) of each query's k nearest rows of another id, ties to the smaller id; distances are sums of squared differences in double.

    ``approx``: squared distances up to rounding, infinite for rows that a query
    does not look at; ``bound``: distance beyond which a query wants no rows.
    """
    approx = _squares(q, x) if approx is None else approx
    approx[q_ids[:, None] == ids[None, :]] = np.inf
    slack = 1e-9 + 8 * (x.shape[1] + 4) * np.finfo(float).eps * ((q * q).sum(1) + (x * x).sum(1).max())
    limit = np.full(len(q), np.inf) if bound is None else bound * bound + slack
    near = (approx <= limit[:, None]) & np.isfinite(approx)
    many = np.flatnonzero(near.sum(1) > k)
    if len(many):
        limit[many] = np.minimum(limit[many], np.partition(approx[many], k - 1, axis=1)[:, k - 1] + slack[many])  # ties may reach past the k-th
        near[many] &= approx[many] <= limit[many, None]
    at, row = np.nonzero(near)
    step = max(1, HELD // x.shape[1])
    d = np.concatenate([np.sqrt(((x[row[i : i + step]] - q[at[i : i + step]]) ** 2).sum(1)) for i in range(0, max(1, len(at)), step)])
    if bound is not None:
        kept = d <= bound[at]
        at, row, d = at[kept], row[kept], d[kept]
    order = np.lexsort((ids[row], d, at))
    order = order[np.arange(len(order)) - np.searchsorted(at, at[order]) < k]
    return at[order], row[order], d[order]


def brute_force(rows: DataFrame, size: int, q_ids: np.ndarray, q: np.ndarray, k: int, extra: str = "leaf") -> DataFrame:
    """Exact k nearest rows of a bounded set of queries, with one more column of the rows."""
    shared = rows.sparkSession.sparkContext.broadcast((q_ids, q))

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        q_ids, q = shared.value
        for b in batches:
            if b.num_rows:
                ids = b.column("vec_id").to_numpy()
                at, row, d = nearest_rows(q_ids, q, ids, matrix(b.column("v"), size), k)
                yield pa.RecordBatch.from_arrays([pa.array(q_ids[at]), pa.array(ids[row]), pa.array(d), b.column(extra).take(pa.array(row))], ["query_id", "vec_id", "score", extra])

    return _top(arrow_map(rows.select("vec_id", "v", extra), find, f"query_id long, vec_id long, score double, {extra} long"), k)


def _blocks(counts: np.ndarray, rows: int) -> tuple[np.ndarray, np.ndarray]:
    """First block and number of blocks of every leaf: leaves side by side share one of up to ``rows`` rows, larger leaves have several of their own."""
    first, width, block, held = np.zeros(len(counts), np.int64), np.maximum(1, -(-counts // rows)), 0, 0
    for leaf, n in enumerate(counts.tolist()):
        if held and held + n > rows:
            block, held = block + 1, 0
        first[leaf] = block
        held += n
        if width[leaf] > 1:
            block, held = block + int(width[leaf]), 0
    return first, width


def _rounds(longest: int) -> list[tuple[int, int]]:
    """Places of the leaves each round opens; the last takes a short rest with it."""
    out, start, end = [], 0, FIRST
    while start < longest:
        end = longest if longest <= 2 * end else end
        out.append((start, end))
        start, end = end, end * WIDER
    return out


def _top(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy("score", "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def search(vectors: DataFrame, is_query: Column, k: int = NEIGHBOURS, recall: float = RECALL) -> DataFrame:
    """k nearest rows found for every row that ``is_query`` picks: query_id, rank, vec_id, score, and for all alike the leaves opened, those there are, and the recall of the calibration queries.

    Vectors that are null, all zero, of another than the usual length, or hold
    null or non-finite components take no part, nor do null ids; rows with equal
    vec_id are one row (its smallest vector). Repeated vectors are candidates
    each. Fewer candidates than k give all of them; an empty table no rows.
    """
    spark = vectors.sparkSession
    size = vector_size(vectors)
    if not size:
        return spark.createDataFrame([], _RESULT)
    rows = materialise(usable(vectors, size), "vectors")
    total = rows.count()
    spread = F.pmod(F.xxhash64(F.lit("ann"), "vec_id"), F.lit(1_000_000_000))
    pick = lambda df, n, of: df.where(spread < int(min(1.0, n / max(1, of)) * 1_000_000_000)).orderBy("vec_id").toArrow()
    sample = pick(rows, SAMPLE, total).combine_chunks()
    if not sample.num_rows:
        sample = rows.orderBy(spread).limit(1000).toArrow().combine_chunks()
    if not sample.num_rows:
        return spark.createDataFrame([], _RESULT)
    leaves = max(1, total // LEAF_ROWS)
    tree = KMeansTree(matrix(sample.column("v").combine_chunks(), size), max(LEAF_SAMPLE, len(sample) // leaves))
    shared = spark.sparkContext.broadcast(tree)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("vec_id"), b.column("v"), pa.array(shared.value.assign(matrix(b.column("v"), size)))], ["vec_id", "v", "leaf"])

    index = materialise(arrow_map(rows, place, "vec_id long, v array<double>, leaf long"), "leaves")
    counts = np.zeros(tree.leaves, np.int64)  # no more than SAMPLE / LEAF_SAMPLE * BRANCHES
    for r in index.groupBy("leaf").count().collect():
        counts[r["leaf"]] = r["count"]

    queries = index.where(is_query).select(F.col("vec_id"), "v")
    asked = queries.count()
    probe = pick(queries, CALIBRATION, asked).combine_chunks()
    most, reached = _widen(index, size, tree, counts, probe, k, recall)

    def bins(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = pa.array(shared.value.best_bins(matrix(b.column("v"), size), counts, most, k + 1), pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([b.column("vec_id"), b.column("v"), found], ["vec_id", "v", "leaves"])

    opened = materialise(arrow_map(queries, bins, "vec_id long, v array<double>, leaves array<int>"), "opened")
    largest = max(1, BLOCK_BYTES // (8 * size))
    first, width = _blocks(counts, min(largest, max(BLOCK_ROWS, total // BLOCKS)))
    spots = F.broadcast(spark.createDataFrame(list(zip(range(tree.leaves), first.tolist(), width.tolist())), "leaf long, first long, width long"))
    index = index.join(spots, "leaf").select((F.col("first") + F.pmod(F.xxhash64("vec_id"), "width")).alias("block"), "leaf", "vec_id", "v")
    nothing = [F.lit(None).cast("array<int>").alias("leaves"), F.lit(None).cast("double").alias("bound")]

    def deal(start: int, end: int):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                row, block, mine, held = [], [], [], 0
                for r, leaves in enumerate(b.column("leaves")):
                    leaves = leaves.values.to_numpy()[start:end]
                    wide = width[leaves]
                    spot = np.repeat(first[leaves], wide) + np.arange(wide.sum()) - np.repeat(np.cumsum(wide) - wide, wide)
                    order = np.argsort(spot, kind="stable")
                    found, at = np.unique(spot[order], return_index=True)
                    row.append(np.full(len(found), r))
                    block.append(found)
                    mine += np.split(np.repeat(leaves, wide)[order], at[1:]) if len(found) else []
                    held += len(found)
                    if held * size >= HELD or r + 1 == b.num_rows:
                        take = pa.array(np.concatenate(row))
                        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(block), pa.int64()), b.column("vec_id").take(take), b.column("v").take(take), pa.array(mine, pa.list_(pa.int32())), b.column("bound").take(take)], ["block", "vec_id", "v", "leaves", "bound"])
                        row, block, mine, held = [], [], [], 0

        return run

    def meet(table: pa.Table) -> pa.Table:
        asks = table.column("leaves").is_valid()
        ask, own = table.filter(asks).combine_chunks(), table.filter(pa.compute.invert(asks)).combine_chunks()
        out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
        if len(ask) and len(own):
            own = own.take(pa.array(np.argsort(own.column("leaf").to_numpy(), kind="stable")))
            ids, x = own.column("vec_id").to_numpy(), matrix(own.column("v").combine_chunks(), size)
            q_ids, q, bound = ask.column("vec_id").to_numpy(), matrix(ask.column("v").combine_chunks(), size), ask.column("bound").to_numpy()
            leaf, begin = np.unique(own.column("leaf").to_numpy(), return_index=True)
            stop = [*begin[1:].tolist(), len(ids)]
            lists = ask.column("leaves").combine_chunks()
            asked_leaf, asker = lists.flatten().to_numpy(), np.repeat(np.arange(len(q)), pa.compute.list_value_length(lists).to_numpy())
            of_leaf = [asker[asked_leaf == n] for n in leaf.tolist()]  # ascending
            step = max(1, HELD // len(ids))
            for at in range(0, len(q), step):
                approx = np.full((min(step, len(q) - at), len(ids)), np.inf)
                for lo, hi, who in zip(begin.tolist(), stop, of_leaf):
                    who = who[np.searchsorted(who, at) : np.searchsorted(who, at + step)]
                    if len(who):
                        approx[who - at, lo:hi] = _squares(q[who], x[lo:hi])
                part = slice(at, at + step)
                who, row, d = nearest_rows(q_ids[part], q[part], ids, x, k, approx, bound[part])
                out.append((q_ids[part][who], ids[row], d))
        return pa.table(dict(zip(["query_id", "vec_id", "score"], map(np.concatenate, zip(*out)))))

    best, longest = None, opened.agg(F.max(F.size("leaves"))).first()[0] or 0
    for start, end in _rounds(longest):
        if best is None:
            asking = opened.withColumn("bound", F.lit(float("inf")))
        else:
            kth = best.where(F.col("rank") == k).select(F.col("query_id").alias("vec_id"), F.col("score").alias("bound"))
            asking = opened.where(F.size("leaves") > start).join(kth, "vec_id", "left").withColumn("bound", F.coalesce("bound", F.lit(float("inf"))))
        dealt = materialise(arrow_map(asking, deal(start, end), "block long, vec_id long, v array<double>, leaves array<int>, bound double"), "dealt")
        # the queries of a block meet its rows, each in parts of bounded size
        load = F.broadcast(dealt.groupBy("block").agg(F.ceil(F.count(F.lit(1)) / largest).cast("int").alias("parts")))
        left = dealt.join(load, "block").select("block", F.pmod(F.xxhash64("vec_id"), "parts").cast("int").alias("part"), F.lit(None).cast("long").alias("leaf"), "vec_id", "v", "leaves", "bound")
        right = index.join(load, "block").select("block", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), "leaf", "vec_id", "v", *nothing)
        met = grouped_arrow_map(left.union(right), ["block", "part"], meet, "query_id long, vec_id long, score double")
        before, best = best, _top(met if best is None else best.drop("rank").union(met), k)
        if end < longest:
            best = materialise(best, "best")
            discard(dealt)
            if before is not None:
                discard(before)
    if best is None:
        return spark.createDataFrame([], _RESULT)
    return best.select("query_id", "rank", "vec_id", "score", F.lit(most).alias("leaves"), F.lit(tree.leaves).alias("all_leaves"), F.lit(reached).alias("recall"))


def _widen(index: DataFrame, size: int, tree: KMeansTree, counts: np.ndarray, probe: pa.Table, k: int, recall: float) -> tuple[int, float]:
    """Smallest number of leaves with the wanted mean recall over the calibration queries, and the recall they reach with it."""
    if not len(probe):
        return tree.leaves, 1.0
    ids, q = probe.column("vec_id").to_numpy(), matrix(probe.column("v").combine_chunks(), size)
    true = brute_force(index, size, ids, q, k).select("query_id", "leaf").toArrow()
    order = {i: {leaf: n for n, leaf in enumerate(leaves.tolist())} for i, leaves in zip(ids.tolist(), tree.best_bins(q, counts, tree.leaves, 0))}
    opened = np.sort([order[i][leaf] + 1 for i, leaf in zip(true.column("query_id").to_pylist(), true.column("leaf").to_pylist())])
    if not len(opened):
        return tree.leaves, 1.0
    most = int(opened[min(len(opened) - 1, int(np.ceil(recall * len(opened))))])
    return most, float((opened <= most).mean())
