"""The structures the indexes are compared with."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .trees import KdTree, NestedBoxTree, SimplexTree, id_hash, nearest, representatives


def _residual(d: int) -> str:
    return " AND ".join(f"x{k} BETWEEN lo{k} AND hi{k}" for k in range(d))


def scan(points: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """No structure: every machine tests its points against the broadcast queries (a bounded batch)."""
    return points.join(F.broadcast(queries), F.expr(_residual(d)))


def scan_cost(points: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """Per query: R = 1, T = points of the largest machine, W = all points, all machines touched."""
    hit = F.coalesce(F.expr(_residual(d)).cast("long"), F.lit(0))
    size = points.crossJoin(F.broadcast(queries)).groupBy("qid", F.spark_partition_id().alias("m")).agg(F.count(F.lit(1)).alias("c"), F.sum(hit).alias("k"))
    found = size.groupBy("qid").agg(F.max("c").alias("T"), F.sum("c").alias("W"), F.count(F.lit(1)).alias("touched"), F.sum("k").alias("k"))
    return queries.select("qid").join(found, "qid", "left").na.fill(0).select("qid", F.lit(1).alias("R"), "T", "W", "touched", "k")


def local_trees(points: DataFrame, queries: DataFrame, d: int, kind: str = "kd") -> DataFrame:
    """One tree on every machine's own points, nothing moved: each query visits all machines.

    Returns (qid, pid, machine, visited, tested) of reported points, and one row
    with a null pid for every machine and query. A machine's points must fit its
    memory; with one partition this is the classical sequential structure.
    """
    return _on_machines(points, queries, d, kind, False)


def _on_machines(points: DataFrame, queries: DataFrame, d: int, kind: str, only_counts: bool) -> DataFrame:
    """:func:`local_trees`; with ``only_counts`` (qid, machine, visited, tested, k) instead, the points counted where they are found.

    A kd-tree is cut only where a query crosses it, with the visits of the whole
    tree; points with a null or NaN coordinate belong to no cell of it.
    """
    held = queries.toArrow()
    xs = [f"x{k}" for k in range(d)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        from ..plans.query import _query_matrix

        table = pa.Table.from_batches(list(batches)) if (batches := list(batches)) else None
        if table is None or not len(table):
            return
        x = np.stack([table.column(c).to_numpy() for c in xs], axis=1)
        pid = table.column("pid").to_numpy()
        if kind == "kd" and (gone := np.isnan(x).any(1)).any():
            x, pid = x[~gone], pid[~gone]
        h, me = id_hash(pid), TaskContext.get().partitionId()
        if kind == "kd":
            for batch in held.combine_chunks().to_batches():
                qids = batch.column("qid").to_numpy()
                for rows, matrix in _query_matrix(batch, kind, d):
                    yield from _kd_answers(x, pid, h, matrix, qids[rows], me, only_counts)
            return
        if kind == "simplex":
            lo, hi = x.min(0), x.max(0)
            tree = SimplexTree.build(x, h, SimplexTree.root_corners(lo, hi), scale=hi - lo)
        else:
            raise ValueError("kind is kd or simplex")
        leaf = tree.assign(x, h)
        order, first, last = tree.leaf_span()
        place = np.empty(len(tree), np.int64)
        place[order] = np.arange(len(order))
        by_leaf = np.argsort(place[leaf], kind="stable")
        edge = np.searchsorted(place[leaf][by_leaf], np.arange(len(order) + 1))
        for batch in held.combine_chunks().to_batches():
            qids = batch.column("qid").to_numpy()
            for rows, matrix in _query_matrix(batch, kind, d):
                got = tree.report(matrix)
                visits = np.bincount(got["visited_query"], minlength=len(rows))
                tested, k = np.zeros(len(rows), np.int64), np.zeros(len(rows), np.int64)
                for q, node, inside in zip(got["query"], got["node"], got["inside"]):
                    own = by_leaf[edge[first[node]] : edge[last[node]]]
                    if not inside:
                        tested[q] += len(own)
                        own = own[_matches(kind, x[own], matrix[q], d)]
                    k[q] += len(own)
                    if not only_counts:
                        yield _rows(np.full(len(own), qids[rows[q]]), pid[own], me, 0, 0)
                yield from _work_rows(qids[rows], me, visits, tested, k, only_counts)

    return points.select("pid", *xs).mapInArrow(run, "qid long, machine int, visited long, tested long, k long" if only_counts else "qid long, pid long, machine int, visited long, tested long")


#: points of a batch that a machine sends
SEND_ROWS = 1 << 16


def _kd_answers(x: np.ndarray, pid: np.ndarray, h: np.ndarray, matrix: np.ndarray, qids: np.ndarray, machine: int, only_counts: bool) -> Iterator[pa.RecordBatch]:
    """The points of one machine in a batch of boxes, and the work of each."""
    got = KdTree.search(x, h, matrix)
    size = got["last"] - got["first"]
    crossed = np.flatnonzero(~got["inside"])
    point = x[got["order"][got["first"][crossed]]]
    box = matrix[got["query"][crossed]]
    size[crossed] = ((point >= box[:, : x.shape[1]]) & (point <= box[:, x.shape[1] :])).all(1)
    tested, k = np.bincount(got["query"][crossed], minlength=len(qids)), np.zeros(len(qids), np.int64)
    np.add.at(k, got["query"], size)
    for q in range(0 if only_counts else len(qids)):
        mine = np.flatnonzero((got["query"] == q) & (size > 0))
        at = np.repeat(got["first"][mine] - (np.cumsum(size[mine]) - size[mine]), size[mine])
        own = got["order"][at + np.arange(len(at))]
        for a in range(0, len(own), SEND_ROWS):
            part = pid[own[a : a + SEND_ROWS]]
            yield _rows(np.full(len(part), qids[q]), part, machine, 0, 0)
    yield from _work_rows(qids, machine, got["visits"], tested, k, only_counts)


def _work_rows(qids: np.ndarray, machine: int, visits: np.ndarray, tested: np.ndarray, k: np.ndarray, only_counts: bool) -> Iterator[pa.RecordBatch]:
    if only_counts:
        cols = [pa.array(qids, pa.int64()), pa.array(np.full(len(qids), machine), pa.int32()), *(pa.array(v, pa.int64()) for v in (visits, tested, k))]
        yield pa.RecordBatch.from_arrays(cols, ["qid", "machine", "visited", "tested", "k"])
        return
    for q in range(len(qids)):
        yield _rows(np.array([qids[q]]), [None], machine, int(visits[q]), int(tested[q]))


def _rows(qid, pid, machine: int, visited: int, tested: int) -> pa.RecordBatch:
    n = len(qid)
    cols = [pa.array(qid, pa.int64()), pa.array(pid, pa.int64()), pa.array(np.full(n, machine), pa.int32()), pa.array(np.full(n, visited), pa.int64()), pa.array(np.full(n, tested), pa.int64())]
    return pa.RecordBatch.from_arrays(cols, ["qid", "pid", "machine", "visited", "tested"])


def _matches(kind: str, x: np.ndarray, query: np.ndarray, d: int) -> np.ndarray:
    if kind != "simplex":
        return ((x >= query[:d]) & (x <= query[d:])).all(1)
    ok = np.ones(len(x), bool)
    for plane in query.reshape(-1, d + 1):
        value = plane[0] * x[:, 0]
        for k in range(1, d):
            value = value + plane[k] * x[:, k]
        ok &= value <= plane[d]
    return ok


def local_cost(points: DataFrame, queries: DataFrame, d: int, kind: str = "kd") -> DataFrame:
    """Per query of :func:`local_trees`: R = 1, T, W, machines touched and k; no point leaves its machine."""
    work = _on_machines(points, queries, d, kind, True).withColumn("work", F.expr("visited + tested + k"))
    return work.groupBy("qid").agg(F.lit(1).alias("R"), F.max("work").alias("T"), F.sum("work").alias("W"), F.count(F.lit(1)).alias("touched"), F.sum("k").alias("k"))


def sequential(points: DataFrame, queries: DataFrame, d: int, kind: str = "kd") -> DataFrame:
    """The classical tree on one machine (small inputs only): (qid, pid)."""
    return local_trees(points.coalesce(1), queries, d, kind).where("pid IS NOT NULL").select("qid", "pid")


def sequential_nearest(points: DataFrame, queries: DataFrame, d: int, eps: float = 0.0) -> DataFrame:
    """The nested-box tree on one machine, one point a leaf: (qid, pid, d2, depth visits as most_visits)."""
    held = queries.toArrow()
    xs = [f"x{k}" for k in range(d)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches)) if (batches := list(batches)) else None
        if table is None or not len(table) or not len(held):
            return
        x = np.stack([table.column(c).to_numpy() for c in xs], axis=1)
        pid = table.column("pid").to_numpy()
        lo, hi = NestedBoxTree.root_box(x)
        tree = NestedBoxTree.build(x, id_hash(pid), tuple(lo), tuple(hi))
        reps, ids = representatives(tree, x, pid)
        q = np.stack([held.column(f"q{k}").to_numpy() for k in range(d)], axis=1)
        got = nearest(tree, reps, ids, q, eps)
        depth = tree.array("depth")[got["visited_node"]]
        key, n = np.unique(got["visited_query"] * 4096 + depth, return_counts=True)
        most = np.zeros(len(q), np.int64)
        np.maximum.at(most, key // 4096, n)
        yield pa.RecordBatch.from_arrays([held.column("qid").combine_chunks(), pa.array(got["best_id"]), pa.array(got["best"]), pa.array(most)], ["qid", "pid", "d2", "most_visits"])

    return points.select("pid", *xs).coalesce(1).mapInArrow(run, "qid long, pid long, d2 double, most_visits long")


def sequential_layered(points: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """The classical range tree on one machine in two dimensions: (qid, pid) by implicit heap nodes and sorted lists."""
    if d != 2:
        raise ValueError("the sequential form is two-dimensional")
    from .layered import canonical_nodes

    held = queries.toArrow()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches)) if (batches := list(batches)) else None
        if table is None or not len(table):
            return
        x0, x1, pid = (table.column(c).to_numpy() for c in ("x0", "x1", "pid"))
        order = np.lexsort((id_hash(pid), x0))
        x0, x1, pid = x0[order], x1[order], pid[order]
        depth = max(0, int(np.ceil(np.log2(len(x0)))))
        size = 1 << depth
        levels = []
        for k in range(depth + 1):  # at height k the node of row i is i >> k, its list sorted on x1
            by = np.lexsort((x1, np.arange(len(x1)) >> k))
            levels.append((by, x1[by]))
        for qid, a0, b0, a1, b1 in zip(*(held.column(c).to_pylist() for c in ("qid", "lo0", "hi0", "lo1", "hi1"))):
            first, last = int(np.searchsorted(x0, a0, side="left")), int(np.searchsorted(x0, b0, side="right")) - 1
            if first > last:
                continue
            inner, ends = canonical_nodes(first, last, depth)
            out = []
            for node in inner + ends:
                up = depth - (node.bit_length() - 1)
                start = (node << up) - size
                stop = min(start + (1 << up), len(x0))
                by, keys = levels[up]
                lo, hi = start + np.searchsorted(keys[start:stop], a1, side="left"), start + np.searchsorted(keys[start:stop], b1, side="right")
                out.append(by[lo:hi])
            rows = np.concatenate(out)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(rows), qid)), pa.array(pid[rows])], ["qid", "pid"])

    return points.select("pid", "x0", "x1").coalesce(1).mapInArrow(run, "qid long, pid long")


def nearest_bruteforce(points: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """(qid, pid, d2) by comparing a broadcast batch of queries with all points; ties to the smallest pid."""
    d2 = F.expr(" + ".join(f"(x{k} - q{k}) * (x{k} - q{k})" for k in range(d)))
    pairs = points.crossJoin(F.broadcast(queries)).select("qid", F.struct(d2.alias("d2"), F.col("pid")).alias("s"))
    return pairs.groupBy("qid").agg(F.min("s").alias("s")).select("qid", F.col("s.pid").alias("pid"), F.col("s.d2").alias("d2"))


def sampled_count(sample: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """(qid, estimate): weighted count of a sample in the ranges; good for counts, of no use for reporting."""
    none = queries.select("qid", F.lit(0.0).alias("w"))
    return scan(sample, queries, d).select("qid", "w").unionByName(none).groupBy("qid").agg(F.sum("w").alias("estimate"))
