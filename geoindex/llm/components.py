"""Connected components by alternating star contraction, without any driver-side graph."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise
from .worker import arrow_map


#: edges that one task may finish alone (32 MB of ids)
ONE_TASK = 1 << 21


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges of one partition as stars around the smallest node of each of its components."""
    held = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
    if not held:
        return
    u, v = (np.concatenate(x) for x in zip(*held))
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    low = np.arange(len(nodes))
    while True:  # hook every root to the smallest neighbouring label, then halve the paths
        new = low.copy()
        np.minimum.at(new, low[a], low[b])
        np.minimum.at(new, low[b], low[a])
        while (new[new] != new).any():
            new = new[new]
        if (new == low).all():
            break
        low = new
    own = np.flatnonzero(low != np.arange(len(nodes)))
    yield pa.RecordBatch.from_arrays([pa.array(nodes[own]), pa.array(nodes[low[own]])], ["u", "v"])


def _edges(df: DataFrame) -> DataFrame:
    return df.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def components(links: DataFrame, max_rounds: int = 60, one_task: int = ONE_TASK) -> DataFrame:
    """(node, component) of every node that has a link; component is the smallest node reachable.

    ``links`` holds (u, v) of non-null longs, in any order, repeated or not. Every partition
    first keeps a forest of its edges; what is left is finished by one task if it
    is no more than ONE_TASK edges, else in rounds on all machines. A round points every node's larger neighbours at its smallest neighbour, then
    every node and its smaller neighbours at the smallest; it is written to the
    shared folder, and the loop ends when no edge changes (about log rounds).
    """
    few = arrow_map(_edges(links.select(F.col("u").cast("long"), F.col("v").cast("long"))), _forest, "u long, v long")
    edges = materialise(few, "edges")
    if edges.count() <= one_task:
        stars = materialise(arrow_map(edges.coalesce(1), _forest, "u long, v long"), "stars")
        return stars.select(F.col("u").alias("node"), F.col("v").alias("component")).union(stars.select("v", "v").distinct())
    state = None
    for _ in range(max_rounds):
        now = tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == state or not now[0]:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(edges.select("v", "v").distinct())
        state = now
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        lowest = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(lowest, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = _edges(large.union(lowest.where("u <> m").select("u", F.col("m").alias("v"))))
        lowest = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(lowest, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = materialise(_edges(small.union(lowest.select("u", F.col("m").alias("v")))), "edges")
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
