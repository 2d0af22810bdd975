"""Layered range index: a tree on the first coordinate whose nodes own indexes of the others.

The primary tree is implicit: ``2**depth`` blocks in order of (x0, id), heap ids
for its nodes. Every point is copied to the structure of each of its ancestors;
a structure is sorted on its last coordinate. A query splits [lo, hi] into the
hanging siblings strictly below its split node, whose points need no test on
that coordinate, and the two end leaves, whose points are tested.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import MachineModel
from ..plans.scratch import materialise
from .sampling import sample_deterministic
from .trees import id_hash


def canonical_nodes(first: int, last: int, depth: int) -> tuple[list[int], list[int]]:
    """Heap ids that cover the leaves strictly between two leaves of a tree of the given depth, and the end leaves themselves."""
    base = 1 << depth
    ends = [base + first] + ([base + last] if last != first else [])
    inner = []
    a, b = base + first, base + last
    while a >> 1 != b >> 1 and a != b:
        if not a & 1:
            inner.append(a ^ 1)
        if b & 1:
            inner.append(b ^ 1)
        a, b = a >> 1, b >> 1
    return sorted(inner), ends


def ancestors(leaf: int, depth: int, step: int = 1) -> list[int]:
    """Heap ids of the structures that hold a leaf's points: itself and every ``step``-th ancestor up to the root."""
    node = (1 << depth) + leaf
    keep = [node >> k for k in range(depth + 1)]
    return [v for k, v in enumerate(keep) if k % step == 0 or v == 1]


@dataclass
class Layer:
    """Cuts of the structures of one coordinate: for a structure id its depth and the (value, hash) ends of its leaves."""

    depth: dict[int, int]
    value: dict[int, np.ndarray]
    tie: dict[int, np.ndarray]

    def leaf(self, sid: int, x: np.ndarray, h: np.ndarray) -> np.ndarray:
        """Leaf of points: the first whose end is not before (x, hash)."""
        v, t = self.value[sid], self.tie[sid]
        lo = np.searchsorted(v, x, side="left")
        hi = np.searchsorted(v, x, side="right")
        out = lo.copy()
        tied = np.flatnonzero(hi > lo)
        for a in np.unique(lo[tied]).tolist():  # points that tie with a cut, all of one cut value together
            rows = tied[lo[tied] == a]
            out[rows] = a + np.searchsorted(t[a : hi[rows[0]]], h[rows], side="left")
        return out

    def between(self, sid: int, low: float, high: float) -> tuple[int, int]:
        """Leaves that may hold ``low`` and ``high``."""
        v = self.value[sid]
        return int(np.searchsorted(v, low, side="left")), int(np.searchsorted(v, high, side="right"))


@dataclass
class LayeredIndex:
    """``copies`` are the stored lists; None if they are made when a query asks for them, from ``base``, the table the last fan-out starts from."""

    d: int
    layers: list[Layer]
    copies: DataFrame | None
    points: DataFrame
    meta: dict
    base: DataFrame | None = None

    def lists(self, sids: np.ndarray | None = None) -> DataFrame:
        """The rows of some lists, or of all."""
        if self.copies is None:
            xs = [f"x{k}" for k in range(self.d)]
            return _fan_out(self.base, self.layers[-1], xs[-2], xs, self.meta["step"], sids)
        return self.copies if sids is None else self.copies.where(F.col("sid").isin([int(s) for s in sids]))


def _cuts(table: pa.Table, groups: dict[int, int], axis: str, s: int) -> Layer:
    """Equal-weight cuts of each structure's sample into as many leaves as its size asks for."""
    sid, pid, x = table.column("sid").to_numpy(), table.column("pid").to_numpy(), table.column(axis).to_numpy()
    w = table.column("w").to_numpy() if "w" in table.column_names else np.ones(len(x))
    h = id_hash(pid)
    layer = Layer({}, {}, {})
    for g, size in groups.items():
        rows = np.flatnonzero(sid == g)
        rows = rows[np.lexsort((h[rows], x[rows]))]
        depth = max(0, math.ceil(math.log2(max(1, size / s)))) if len(rows) else 0
        depth = min(depth, int(math.log2(max(1, len(rows)))))
        run = np.cumsum(w[rows])
        marks = np.searchsorted(run, np.arange(1, 1 << depth) * run[-1] / (1 << depth)) if len(rows) else np.zeros(0, np.int64)
        layer.depth[g], layer.value[g], layer.tie[g] = depth, x[rows[marks]], h[rows[marks]]
    return layer


def build_layered(points: DataFrame, d: int, machines: int = 8, model: MachineModel | None = None, deterministic: bool = False, fanout: int = 2, seed: int = 42, max_d: int = 3, stored: bool = False, keep_lists: bool = True) -> LayeredIndex:
    """Build over (pid, x0.., payload); rows with null or NaN coordinates are left out.

    ``fanout`` 2**b keeps only every b-th level of structures (fewer copies, up
    to ``fanout`` siblings a level in queries). d over ``max_d`` is refused: the
    copies grow by log n with every dimension. ``stored`` points are read from a
    table and need not be written again. Without ``keep_lists`` (d > 1) only the
    cuts are made, and a query makes the lists it asks for (:func:`layered_cost`).
    """
    if d > max_d:
        raise ValueError(f"{d} dimensions would need about log^{d - 1} n copies; raise max_d to allow it")
    step = int(math.log2(fanout))
    xs = [f"x{k}" for k in range(d)]
    points = points.where(" AND ".join(f"{c} IS NOT NULL AND NOT isnan({c})" for c in xs))
    points = points if stored else materialise(points, "points")
    n = points.count()
    model = model or MachineModel(n, machines)
    current = points.select(F.lit(1).cast("long").alias("sid"), "pid", *xs)
    layers = []
    for axis in xs[:-1]:
        groups = {r["sid"]: r["count"] for r in current.groupBy("sid").count().collect()}
        want = 16 * machines * math.log(max(2, n))
        if deterministic and len(groups) == 1:
            sample = sample_deterministic(current.select("pid", F.col(axis).alias("x0")), 1, int(max(64, 8 * machines)), kernel="interval").select(F.lit(1).cast("long").alias("sid"), "pid", F.col("x0").alias(axis), "w")
        else:
            share = current.sparkSession.createDataFrame([(g, min(1.0, want / c)) for g, c in groups.items()], "sid long, _p double")
            sample = current.join(F.broadcast(share), "sid").where(F.pmod(F.xxhash64(F.lit(0 if deterministic else seed), "pid"), F.lit(1 << 30)) < F.col("_p") * (1 << 30)).select("sid", "pid", axis)
        layer = _cuts(sample.toArrow(), groups, axis, model.s)
        layers.append(layer)
        if axis == xs[-2] and not keep_lists:
            return LayeredIndex(d, layers, None, points, {"n": n, "s": model.s, "m": model.m, "fanout": fanout, "step": step, "depth": layers[0].depth.get(1, 0)}, current)
        current = materialise(_fan_out(current, layer, axis, xs, step), "copies")
    parts = int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    copies = materialise(current.repartitionByRange(parts, "sid", xs[-1]).sortWithinPartitions("sid", xs[-1]), "layered")
    return LayeredIndex(d, layers, copies, points, {"n": n, "s": model.s, "m": model.m, "fanout": fanout, "step": step, "depth": layers[0].depth.get(1, 0) if layers else 0})


def _fan_out(points: DataFrame, layer: Layer, axis: str, xs: list[str], step: int, only: np.ndarray | None = None) -> DataFrame:
    """One copy of every point for each structure on its path (of those in ``only``); structure ids are paths, so no communication names them."""
    shared = points.sparkSession.sparkContext.broadcast(layer)

    def copy(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        layer = shared.value
        for b in batches:
            sid, pid = b.column("sid").to_numpy(), b.column("pid").to_numpy()
            x, h = b.column(axis).to_numpy(), id_hash(pid)
            for g in np.unique(sid).tolist():
                rows = np.flatnonzero(sid == g)
                leaf, depth = layer.leaf(g, x[rows], h[rows]), layer.depth[g]
                for up in {depth - (v.bit_length() - 1) for v in ancestors(0, depth, step)}:
                    own = (g << 20) | (((1 << depth) + leaf) >> up)
                    asked = slice(None) if only is None else np.isin(own, only)
                    out = b.take(pa.array(rows[asked]))
                    yield out.set_column(0, "sid", pa.array(own[asked]))

    return points.select("sid", "pid", *xs).mapInArrow(copy, "sid long, pid long, " + ", ".join(f"{c} double" for c in xs))


def structures(index: LayeredIndex, queries: DataFrame) -> DataFrame:
    """(query columns, sid): the last-level structures whose sorted lists answer a query."""
    shared = queries.sparkSession.sparkContext.broadcast((index.layers, index.meta["step"]))

    def descend(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield _descend(*shared.value, b)

    fields = ", ".join(f"`{c}` {t}" for c, t in queries.dtypes)
    return queries.mapInArrow(descend, f"{fields}, sid long")


def _descend(layers: list[Layer], step: int, b: pa.RecordBatch) -> pa.RecordBatch:
    """A batch of queries with the structures that each needs."""
    rows, sids = [], []
    for r in range(b.num_rows):
        found = [1]
        for k, layer in enumerate(layers):
            low, high = b.column(f"lo{k}")[r].as_py(), b.column(f"hi{k}")[r].as_py()
            found = [(g << 20) | node for g in found if g in layer.depth for node in _needed(layer, g, low, high, step)]
        rows += [r] * len(found)
        sids += found
    return b.take(pa.array(rows, pa.int64())).append_column("sid", pa.array(sids, pa.int64()))


def _needed(layer: Layer, sid: int, low: float, high: float, step: int) -> list[int]:
    """Stored structures that cover the range: canonical nodes (or their stored descendants) and end leaves."""
    depth = layer.depth[sid]
    inner, ends = canonical_nodes(*layer.between(sid, low, high), depth)
    out = list(ends)
    while inner:
        node = inner.pop()
        up = depth - (node.bit_length() - 1)
        if up % step == 0:
            out.append(node)
        else:
            inner += [2 * node, 2 * node + 1]
    return out


def layered_report(index: LayeredIndex, queries: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """(qid, columns) of all points in the rectangles; payload comes by a join on pid."""
    hits = _hits(index, queries).select("qid", "pid")
    columns = columns or index.points.columns
    return hits.join(index.points, "pid").select("qid", *columns)


def _hits(index: LayeredIndex, queries: DataFrame) -> DataFrame:
    test = " AND ".join(f"x{k} BETWEEN lo{k} AND hi{k}" for k in range(index.d))
    if index.d == 1:
        return queries.join(index.copies, F.expr(test))
    return structures(index, queries).join(index.copies, "sid").where(test)


def layered_count(index: LayeredIndex, queries: DataFrame) -> DataFrame:
    """(qid, n), with 0 for queries without hits; no payload is read."""
    none = queries.select("qid", F.lit(None).cast("long").alias("pid"))
    return _hits(index, queries).select("qid", "pid").unionByName(none).groupBy("qid").agg(F.count("pid").alias("n"))


def layered_cost(index: LayeredIndex, queries: DataFrame) -> DataFrame:
    """Per query (d > 1): T (largest list), W (points tested and reported), lists touched and k.

    A list is tested point by point here, where a sorted one would be cut by
    search. A batch of few queries descends on the driver, and only the lists it
    asks for are read (or made).
    """
    from ..plans.query import LOCAL_QUERIES

    inside = F.expr(" AND ".join(f"x{k} BETWEEN lo{k} AND hi{k}" for k in range(index.d))).cast("long")
    few = queries.limit(LOCAL_QUERIES + 1).toArrow()
    asked, sids = structures(index, queries), None
    if few.num_rows <= LOCAL_QUERIES:
        parts = [_descend(index.layers, index.meta["step"], b) for b in few.combine_chunks().to_batches()]
        table = pa.Table.from_batches(parts) if parts else few
        if parts and len(table):
            asked, sids = F.broadcast(queries.sparkSession.createDataFrame(table)), np.unique(table.column("sid").to_numpy())
    lists = index.lists(sids).join(asked, "sid").groupBy("qid", "sid").agg(F.count(F.lit(1)).alias("c"), F.sum(inside).alias("out"))
    found = lists.groupBy("qid").agg(F.max(F.col("c") + F.col("out")).alias("T"), F.sum(F.col("c") + F.col("out")).alias("W"), F.count(F.lit(1)).alias("touched"), F.sum("out").alias("k"))
    return queries.select("qid").join(found, "qid", "left").na.fill(0)


def layered_space(index: LayeredIndex) -> DataFrame:
    """Words stored, copies a point, and the bound: (copies, per_point, bound)."""
    from ..model import layered_space_bound

    n = index.meta["n"]
    total = index.copies.agg(F.count(F.lit(1)).alias("copies"))
    return total.select("copies", (F.col("copies") / max(1, n)).alias("per_point"), F.lit(layered_space_bound(n, index.d)).alias("bound"))
