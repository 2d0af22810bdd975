"""Answering queries from a block index.

A query relation is turned into an equi-join: the broadcast tree is descended by
all queries in Arrow batches, which gives (qid, block_id, inside); the points are
joined on block_id, those of blocks wholly inside a query are reported without
a test, and only the others keep the residual predicate on the coordinates.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.trees import nearest
from .index import BESIDE, Index
from .scratch import materialise

#: queries of a batch that descend on the driver; candidates that are broadcast; block ids and ranges of them in a filter
LOCAL_QUERIES, BROADCAST_CANDIDATES, PRUNE_IDS, PRUNE_RANGES = 4096, 1 << 19, 500, 200


def box_queries(spark: SparkSession, boxes: Sequence[tuple[int, Sequence[tuple[float, float]]]], d: int) -> DataFrame:
    """Query relation (qid, lo0, hi0, ...) from (qid, [(lo, hi), ...]); reversed bounds are an error."""
    rows = []
    for qid, box in boxes:
        if len(box) != d or any(not lo <= hi for lo, hi in box):
            raise ValueError(f"query {qid}: {d} ranges with lo <= hi are asked for")
        rows.append((qid, *(float(v) for side in box for v in side)))
    return spark.createDataFrame(rows, "qid long, " + ", ".join(f"lo{k} double, hi{k} double" for k in range(d)))


def simplex_queries(spark: SparkSession, items: Sequence[tuple[int, Sequence[tuple[Sequence[float], float]]]]) -> DataFrame:
    """Query relation (qid, halfspaces) of conjunctions a.x <= b."""
    rows = [(qid, [(list(map(float, a)), float(b)) for a, b in hs]) for qid, hs in items]
    return spark.createDataFrame(rows, "qid long, halfspaces array<struct<a: array<double>, b: double>>")


def nn_queries(spark: SparkSession, items: Sequence[tuple[int, Sequence[float]]]) -> DataFrame:
    d = len(items[0][1]) if items else 1
    return spark.createDataFrame([(q, *map(float, x)) for q, x in items], "qid long, " + ", ".join(f"q{k} double" for k in range(d)))


def _query_matrix(batch: pa.RecordBatch, index_kind: str, d: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Groups of equal-shaped queries of a batch: (row numbers, matrix)."""
    if index_kind != "simplex":
        cols = [batch.column(f"lo{k}").to_numpy() for k in range(d)] + [batch.column(f"hi{k}").to_numpy() for k in range(d)]
        return [(np.arange(batch.num_rows), np.stack(cols, axis=1))]
    shapes: dict[int, tuple[list, list]] = {}
    for k, hs in enumerate(batch.column("halfspaces").to_pylist()):
        rows, mats = shapes.setdefault(len(hs), ([], []))
        rows.append(k)
        mats.append([v for h in hs for v in (*h["a"], h["b"])])
    return [(np.array(rows), np.array(mats, float)) for rows, mats in shapes.values()]


def _descend(shared: tuple, b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """A batch of queries down the tree: their columns, block_id, inside, visited."""
    tree, first, last, kind, d, beside = shared
    names = ("block_id", "inside", "visited")
    for rows, matrix in _query_matrix(b, kind, d) if b.num_rows else []:
        got = tree.report(matrix)
        n = last[got["node"]] - first[got["node"]]
        q = np.repeat(got["query"], n)
        start = np.repeat(first[got["node"]] - (np.cumsum(n) - n), n)
        block, inside = np.arange(len(q)) + start, np.repeat(got["inside"], n)
        visits = np.bincount(got["visited_query"], minlength=len(rows))
        if beside:
            q, block, inside = (np.concatenate(x) for x in ((q, np.arange(len(rows))), (block, np.full(len(rows), BESIDE)), (inside, np.zeros(len(rows), bool))))
        out = b.take(pa.array(rows[q]))
        for name, values in zip(names, (pa.array(block, pa.int32()), pa.array(inside), pa.array(visits[q], pa.int64()))):
            out = out.append_column(name, values)
        yield out


def candidates(index: Index, queries: DataFrame) -> DataFrame:
    """Blocks that a query must read: the query's columns, block_id, inside, and the nodes visited in the top (once a query)."""
    first, last = index.spans
    shared = queries.sparkSession.sparkContext.broadcast((index.tree, first, last, index.kind, index.d, bool(index.meta.get("beside"))))

    def descend(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield from _descend(shared.value, b)

    fields = ", ".join(f"`{c}` {t}" for c, t in queries.dtypes)
    return queries.mapInArrow(descend, f"{fields}, block_id int, inside boolean, visited long")


def _planned(index: Index, queries: DataFrame) -> tuple[DataFrame, np.ndarray]:
    """The candidates, to be broadcast if they are counted to be few, and the ids of all blocks among them.

    A batch of at most LOCAL_QUERIES queries descends on the driver, which holds
    the tree anyway; a larger one on the executors, and is stored.
    """
    few = queries.limit(LOCAL_QUERIES + 1).toArrow()
    if few.num_rows <= LOCAL_QUERIES:
        first, last = index.spans
        shared = index.tree, first, last, index.kind, index.d, bool(index.meta.get("beside"))
        parts = [x for b in few.combine_chunks().to_batches() for x in _descend(shared, b)]
        if not parts:
            return candidates(index, queries), np.zeros(0, np.int64)
        table = pa.Table.from_batches(parts)
        blocks = np.unique(table.column("block_id").to_numpy())
        cand = queries.sparkSession.createDataFrame(table) if table.num_rows else candidates(index, queries)
        return (F.broadcast(cand) if table.num_rows <= BROADCAST_CANDIDATES else cand), blocks
    cand = materialise(candidates(index, queries), "candidates")
    blocks = cand.groupBy("block_id").agg(F.count(F.lit(1)).alias("n")).toArrow()  # no more rows than blocks
    few = pa.compute.sum(blocks.column("n")).as_py() <= BROADCAST_CANDIDATES
    return (F.broadcast(cand) if few else cand), np.unique(blocks.column("block_id").to_numpy())


def only_blocks(points: DataFrame, blocks: np.ndarray) -> DataFrame:
    """The points of some blocks, by a filter that the scan takes: an id list, or the ranges of ids if there are many.

    Files hold ranges of block ids, so row groups without any of them are not read.
    """
    if not len(blocks):
        return points.where(F.col("block_id").isNull())
    if len(blocks) <= PRUNE_IDS:
        return points.where(F.col("block_id").isin([int(b) for b in blocks]))
    cut = np.flatnonzero(np.diff(blocks) > 1)
    if len(cut) > PRUNE_RANGES:  # the widest gaps are left out, the others read through
        cut = np.sort(cut[np.argsort(-np.diff(blocks)[cut], kind="stable")[:PRUNE_RANGES]])
    lo, hi = blocks[np.concatenate([[0], cut + 1])], blocks[np.concatenate([cut, [len(blocks) - 1]])]
    test = " OR ".join(f"(block_id >= {a} AND block_id <= {b})" for a, b in zip(lo.tolist(), hi.tolist()))
    return points.where(test)


def _residual(kind: str, d: int) -> str:
    if kind == "simplex":
        terms = " + ".join(f"h.a[{k}] * x{k}" for k in range(d))
        return f"forall(halfspaces, h -> {terms} <= h.b)"
    return " AND ".join(f"x{k} BETWEEN lo{k} AND hi{k}" for k in range(d))


def report(index: Index, queries: DataFrame, columns: Sequence[str] | None = None, closed: str = "both") -> DataFrame:
    """(qid, columns) of all points in the queries' ranges (closed on both sides, or left, right, none)."""
    cand, blocks = _planned(index, queries)
    columns = list(columns or [c for c in index.points.columns if c != "block_id"])
    test = f"inside OR ({_residual(index.kind, index.d)})"
    if closed != "both":
        lower, upper = {"left": (">=", "<"), "right": (">", "<="), "none": (">", "<")}[closed]
        test = " AND ".join(f"x{k} {lower} lo{k} AND x{k} {upper} hi{k}" for k in range(index.d))
    return only_blocks(index.points, blocks).join(cand.drop("visited"), "block_id").where(test).select("qid", *columns)


def _crossed(cand: DataFrame, index: Index, blocks: np.ndarray) -> DataFrame:
    """Tested points of the blocks that a query only crosses."""
    return only_blocks(index.points, blocks).join(cand.where("NOT inside"), "block_id").where(_residual(index.kind, index.d))


def count(index: Index, queries: DataFrame) -> DataFrame:
    """(qid, n): stored counts of blocks inside plus tested points of the others; queries without hits have 0."""
    spark = queries.sparkSession
    sizes = spark.createDataFrame([(k, int(index.tree.count[node])) for k, node in enumerate(index.blocks)], "block_id int, cnt long")
    cand, blocks = _planned(index, queries)
    whole = cand.where("inside").join(F.broadcast(sizes), "block_id").select("qid", "cnt")
    cut = _crossed(cand, index, blocks).groupBy("qid").agg(F.count(F.lit(1)).alias("cnt"))
    none = queries.select("qid", F.lit(0).cast("long").alias("cnt"))
    return whole.unionByName(cut).unionByName(none).groupBy("qid").agg(F.sum("cnt").alias("n"))


def aggregate(index: Index, queries: DataFrame, column: str) -> DataFrame:
    """(qid, n, total, low, high) of a column over each range: stored sums of blocks inside, tested points of the others."""
    facts = lambda df: df.agg(F.count(F.lit(1)).alias("n"), F.sum(column).alias("total"), F.min(column).alias("low"), F.max(column).alias("high"))
    stored = index.__dict__.setdefault("_facts", {})
    if column not in stored:
        stored[column] = materialise(facts(index.points.where("block_id >= 0").groupBy("block_id")), "block-facts")
    cand, blocks = _planned(index, queries)
    whole = only_blocks(stored[column], blocks).join(cand.where("inside").select("qid", "block_id"), "block_id").drop("block_id")
    cut = facts(_crossed(cand, index, blocks).groupBy("qid"))
    both = whole.select("qid", "n", "total", "low", "high").unionByName(cut)
    return both.groupBy("qid").agg(F.sum("n").alias("n"), F.sum("total").alias("total"), F.min("low").alias("low"), F.max("high").alias("high"))


def box_join(points: DataFrame, queries: DataFrame, d: int, how: str = "inner", **options) -> DataFrame:
    """Points x rectangles as an equi-join on blocks of an index built for it; ``left`` keeps queries without hits."""
    from .index import build_index

    index = build_index(points, "kd", d, **options)
    hits = report(index, queries)
    return queries.join(hits, "qid", how) if how == "left" else hits


def cost(index: Index, queries: DataFrame) -> DataFrame:
    """Per query: rounds R, T (largest machine), W (all work), touched blocks, k and the largest output of a block.

    Work counts nodes visited, points tested (those of crossed blocks) and
    points reported; blocks are the machines of the second round.
    """
    spark = queries.sparkSession
    sizes = spark.createDataFrame([(k, int(index.tree.count[node])) for k, node in enumerate(index.blocks)], "block_id int, cnt long")
    cand, blocks = _planned(index, queries)
    crossed = cand.where("NOT inside")
    hit = F.expr(_residual(index.kind, index.d))
    cand = cand.join(F.broadcast(sizes), "block_id")
    tested = only_blocks(index.points, blocks).join(crossed, "block_id").groupBy("qid", "block_id").agg(F.sum(hit.cast("long")).alias("out"))
    work = cand.join(tested, ["qid", "block_id"], "left").withColumn("out", F.when(F.col("inside"), F.col("cnt")).otherwise(F.coalesce("out", F.lit(0))))
    work = work.withColumn("work", F.col("out") + F.when(F.col("inside"), 0).otherwise(F.col("cnt")))
    return work.groupBy("qid").agg(F.lit(2).alias("R"), (F.max("visited") + F.max("work")).alias("T"), (F.max("visited") + F.sum("work")).alias("W"), F.count(F.lit(1)).alias("touched"), F.sum("out").alias("k"), F.max("out").alias("k_max"))


def _nn_top(index: Index, queries: DataFrame, eps: float) -> DataFrame:
    """Round one: the top search. Per query its best representative, and one row for every active block with it."""
    first, _ = index.spans
    shared = queries.sparkSession.sparkContext.broadcast((index.tree, index.reps, index.rep_ids, first, index.d))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree, reps, ids, first, d = shared.value
        for b in batches:
            if not b.num_rows:
                continue
            q = np.stack([b.column(f"q{k}").to_numpy() for k in range(d)], axis=1)
            got = nearest(tree, reps, ids, q, eps)
            visits = np.bincount(got["visited_query"], minlength=len(q))
            rows = np.concatenate([np.arange(len(q)), got["leaf_query"]])
            block = np.concatenate([np.full(len(q), -3), first[got["leaf_node"]]])
            out = b.take(pa.array(rows))
            for name, values in (("block_id", pa.array(block, pa.int32())), ("best", pa.array(got["best"][rows])), ("best_pid", pa.array(got["best_id"][rows])), ("visited", pa.array(visits[rows], pa.int64()))):
                out = out.append_column(name, values)
            yield out

    fields = ", ".join(f"`{c}` {t}" for c, t in queries.dtypes)
    return queries.mapInArrow(search, f"{fields}, block_id int, best double, best_pid long, visited long")


def nn_search(index: Index, queries: DataFrame, eps: float = 0.0) -> DataFrame:
    """(qid, pid, d2, distance) of a point within (1 + eps) times the smallest distance; exact with the smallest pid among ties at eps 0."""
    if eps < 0:
        raise ValueError("eps is not negative")
    top = materialise(_nn_top(index, queries, eps), "nn-top")
    d2 = " + ".join(f"(x{k} - q{k}) * (x{k} - q{k})" for k in range(index.d))
    mine = top.where("block_id = -3 AND best < double('inf')").select("qid", F.struct(F.col("best").alias("d2"), F.col("best_pid").alias("pid")).alias("s"))
    asked = top.where("block_id >= 0")
    if index.meta.get("beside"):
        asked = asked.unionByName(top.where("block_id = -3").withColumn("block_id", F.lit(BESIDE)))
    blocks = asked.groupBy("block_id").agg(F.count(F.lit(1)).alias("n")).toArrow()  # no more rows than blocks
    if (pa.compute.sum(blocks.column("n")).as_py() or 0) <= BROADCAST_CANDIDATES:
        asked = F.broadcast(asked)
    near = only_blocks(index.points.select("block_id", "pid", *index.coords), np.unique(blocks.column("block_id").to_numpy()))
    found = near.join(asked, "block_id").withColumn("d2", F.expr(d2)).where("d2 <= best").select("qid", F.struct("d2", "pid").alias("s"))
    best = mine.unionByName(found).groupBy("qid").agg(F.min("s").alias("s"))
    return best.select("qid", F.col("s.pid").alias("pid"), F.col("s.d2").alias("d2"), F.sqrt("s.d2").alias("distance"))


def knn(index: Index, queries: DataFrame, k: int) -> DataFrame:
    """(qid, rank, pid, d2): exact k nearest points, ties to the smaller pid.

    The nearest blocks that hold k points give a bound for each query; only
    blocks nearer than it are searched then.
    """
    tree, d, beside = index.tree, index.d, bool(index.meta.get("beside"))
    leaf_count = np.array(tree.count)[index.blocks]
    shared = queries.sparkSession.sparkContext.broadcast((tree, index.blocks, leaf_count))
    qs = [f"q{j}" for j in range(d)]
    d2 = " + ".join(f"(x{j} - q{j}) * (x{j} - q{j})" for j in range(d))

    def blocks_of(bounded: bool):
        def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            tree, blocks, sizes = shared.value
            for b in batches:
                if not b.num_rows:
                    continue
                q = np.stack([b.column(c).to_numpy() for c in qs], axis=1)
                rows, found = [], []
                for r in range(len(q)):
                    far = _block_distance2(tree, blocks, q[r])
                    far[sizes == 0] = np.inf
                    if bounded:
                        use = np.flatnonzero(far <= b.column("bound")[r].as_py())
                        use = np.append(use, BESIDE) if beside else use
                    else:
                        order = np.argsort(far, kind="stable")
                        use = order[: int(np.searchsorted(np.cumsum(sizes[order]), k)) + 1]
                        use = use[sizes[use] > 0]
                        use = np.append(use, BESIDE) if beside else use
                    rows.append(np.full(len(use), r))
                    found.append(use)
                rows, found = np.concatenate(rows), np.concatenate(found)
                yield b.take(pa.array(rows)).append_column("block_id", pa.array(found, pa.int32()))

        return pick

    fields = "qid long, " + ", ".join(f"{c} double" for c in qs)
    home = queries.select("qid", *qs).mapInArrow(blocks_of(False), f"{fields}, block_id int")
    near = Window.partitionBy("qid").orderBy("d2", "pid")
    points = index.points.select("block_id", "pid", *index.coords)
    ranked = home.join(points, "block_id").withColumn("d2", F.expr(d2)).withColumn("rank", F.row_number().over(near)).where(f"rank <= {k}")
    bound = ranked.groupBy("qid").agg(F.when(F.count(F.lit(1)) >= k, F.max("d2")).otherwise(float("inf")).alias("bound"))
    wide = queries.select("qid", *qs).join(bound, "qid").mapInArrow(blocks_of(True), f"{fields}, bound double, block_id int")
    found = wide.join(points, "block_id").withColumn("d2", F.expr(d2)).where("d2 <= bound")
    return found.withColumn("rank", F.row_number().over(near)).where(f"rank <= {k}").select("qid", "rank", "pid", "d2")


def _block_distance2(tree, blocks: np.ndarray, q: np.ndarray) -> np.ndarray:
    gap = np.maximum(np.maximum(tree.array("lo")[blocks] - q, q - tree.array("hi")[blocks]), 0)
    return (gap * gap).sum(1)
