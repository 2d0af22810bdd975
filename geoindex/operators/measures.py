"""Measures of trees and indexes as DataFrames."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import height_bound, phi_bound
from ..plans.index import Index
from .trees import KdTree, NestedBoxTree, SimplexTree, Tree, id_hash


def tree_stats(index: Index) -> DataFrame:
    """height, its bound, log2 n, blocks, largest block, largest leaf ratio, restarts, levels."""
    n, s, r = index.meta["n"], index.meta["s"], index.meta["r"]
    counts = [index.tree.count[k] for k in index.blocks]
    local = max((int(np.ceil(np.log2(max(1, c)))) for c in counts), default=0)
    row = (index.tree.height() + local, height_bound(n, s, r), float(np.log2(max(2, n))), len(counts), max(counts, default=0), index.meta["leaf_ratio"], index.meta["restarts"], index.meta["levels"])
    return index.points.sparkSession.createDataFrame([row], "height int, bound double, log2_n double, blocks int, largest long, leaf_ratio double, restarts int, levels int")


def crossings(tree: Tree, axis: int, value: float) -> int:
    """Nodes of a box tree whose inside meets an axis-parallel hyperplane."""
    lo, hi = tree.array("lo")[:, axis], tree.array("hi")[:, axis]
    return int(((lo < value) & (value < hi)).sum())


def whole_tree(index_kind: str, x: np.ndarray, pid: np.ndarray) -> Tree:
    """A tree down to single points on the driver, for the bounded inputs of property checks."""
    h, lo, hi = id_hash(pid), x.min(0), x.max(0)
    if index_kind == "kd":
        return KdTree.build(x, h, lo, hi)
    if index_kind == "nested_box":
        lo, hi = NestedBoxTree.root_box(x)
        return NestedBoxTree.build(x, h, tuple(lo), tuple(hi))
    return SimplexTree.build(x, h, SimplexTree.root_corners(lo, hi), scale=hi - lo)


def crossing_bound_holds(tree: KdTree, lines: list[tuple[int, float]]) -> bool:
    """Every line crosses at most phi(height) cells."""
    bound = phi_bound(tree.height())
    return all(crossings(tree, axis, value) <= bound for axis, value in lines)


def crossing_counts(index: Index, leaf_sizes: tuple[int, ...] = (16, 4, 1), lines: int = 40, seed: int = 3) -> dict[int, np.ndarray]:
    """Nodes that each of ``lines`` random lines crosses in the whole index, for the trees that stop at each of the leaf sizes.

    All points count: the nodes over the blocks are counted on the driver, and
    every block is cut down to single points and counted where it lies. A tree
    that stops at leaf size s has the nodes whose parent holds more than s points.
    The lines are in random directions, or upright for box trees.
    """
    tree, coords = index.tree, index.coords
    ends = index.points.agg(*[f(c) for c in coords for f in (F.min, F.max)]).first()
    lo, hi = np.array(ends[::2], float), np.array(ends[1::2], float)
    rng = np.random.default_rng(seed)
    normal = rng.normal(size=(lines, index.d)) / np.maximum(hi - lo, 1e-9)
    through = lo + rng.random((lines, index.d)) * (hi - lo)
    roots = [(tree.geometry[k], tree.depth[k]) for k in index.blocks]
    shared = index.points.sparkSession.sparkContext.broadcast((index.kind, roots, getattr(tree, "scale", None), normal, through))

    def count(table: pa.Table) -> pa.Table:
        kind, roots, scale, normal, through = shared.value
        x = np.stack([table.column(c).to_numpy() for c in coords], axis=1)
        h = id_hash(table.column("pid").to_numpy())
        geometry, depth = roots[table.column("block_id")[0].as_py()]
        local = SimplexTree.build(x, h, geometry[0], scale=scale) if kind == "simplex" else KdTree.build(x, h, *geometry, depth=depth)
        found = _crossed_by_leaf_size(local, normal, through, leaf_sizes)
        return pa.table({"leaf_size": pa.array(leaf_sizes, pa.int64()), "crossed": pa.array(found.tolist(), pa.list_(pa.int64()))})

    total = _crossed_by_leaf_size(tree, normal, through, leaf_sizes)
    at = {s: k for k, s in enumerate(leaf_sizes)}
    inside = index.points.select("block_id", "pid", *coords).groupBy("block_id").applyInArrow(count, "leaf_size long, crossed array<long>")
    sums = [F.sum(F.col("crossed")[k]).alias(f"c{k}") for k in range(lines)]
    for r in inside.groupBy("leaf_size").agg(*sums).collect():
        total[at[r["leaf_size"]]] += np.array(r[1:], np.int64)
    return {s: total[k] + 1 for s, k in at.items()}


def _crossed_by_leaf_size(tree: Tree, normal: np.ndarray, through: np.ndarray, leaf_sizes: tuple[int, ...]) -> np.ndarray:
    """Crossed nodes by leaf size and line; the root is left to the tree above it."""
    parent = tree.array("parent")
    above = np.where(parent >= 0, tree.array("count")[parent], 0)
    out = np.zeros((len(leaf_sizes), len(normal)), np.int64)
    for k, (a, p) in enumerate(zip(normal, through)):
        if isinstance(tree, SimplexTree):
            side = tree.array("corners") @ a - float(a @ p)
            crossed = (side.min(1) < 0) & (side.max(1) > 0)
        else:
            crossed = (tree.array("lo")[:, 0] < p[0]) & (p[0] < tree.array("hi")[:, 0])
        out[:, k] = [(crossed & (above > s)).sum() for s in leaf_sizes]
    return out


def crossing_slope(index: Index, leaf_sizes: tuple[int, ...] = (16, 4, 1), lines: int = 40, seed: int = 3) -> float:
    """Slope of log(mean nodes crossed) against log(points / leaf size), over all points of an index."""
    found = crossing_counts(index, leaf_sizes, lines, seed)
    logs = [(np.log(index.meta["n"] / s), np.log(max(1.0, float(c.mean())))) for s, c in found.items()]
    a = np.array(logs)
    return float(np.polyfit(a[:, 0], a[:, 1], 1)[0])


def decay_holds(tree: NestedBoxTree) -> dict[str, bool]:
    """Two thirds of the points at most after 4 levels, two thirds of the longest side after 4 d levels, aspect ratio at most 3, holes inside."""
    parent, count = tree.array("parent"), tree.array("count")
    lo, hi = tree.array("lo"), tree.array("hi")
    side = hi - lo
    size = side.max(1)

    def up(steps: int) -> np.ndarray:
        node = np.arange(len(tree))
        for _ in range(steps):
            node = np.where(node >= 0, parent[node], -1)
        return node

    four, many = up(4), up(4 * tree.d)
    hlo, hhi = tree.array("hole_lo"), tree.array("hole_hi")
    has = ~np.isnan(hlo).any(1)
    ok4, okm = four >= 0, many >= 0
    return {
        "population": bool((3 * count[ok4] <= 2 * count[four[ok4]]).all()),
        "size": bool((3 * size[okm] <= 2 * size[many[okm]] * (1 + 1e-9)).all()),
        "aspect": bool((size <= 3 * side.min(1) * (1 + 1e-9)).all()),
        "hole_inside": bool(((hlo[has] >= lo[has] - 1e-12) & (hhi[has] <= hi[has] + 1e-12)).all()),
    }


def reps_inside(tree: NestedBoxTree, reps: np.ndarray) -> bool:
    """Every representative lies in its outer box and outside its hole."""
    has = ~np.isnan(reps).any(1)
    lo, hi, hlo, hhi = (tree.array(k)[has] for k in ("lo", "hi", "hole_lo", "hole_hi"))
    x = reps[has]
    in_box = ((x >= lo) & (x < hi)).all(1)
    in_hole = ((x >= hlo) & (x < hhi)).all(1)
    return bool((in_box & ~in_hole).all())


def interior_balance(tree: KdTree) -> bool:
    """Children hold at most half of their node's points, rounded up."""
    left, right, count = tree.array("left"), tree.array("right"), tree.array("count")
    inner = left >= 0
    return bool((np.maximum(count[left[inner]], count[right[inner]]) <= (count[inner] + 1) // 2).all())


def numpy_points(df: DataFrame, d: int) -> tuple[np.ndarray, np.ndarray]:
    """A bounded point set on the driver."""
    table = df.select("pid", *[f"x{k}" for k in range(d)]).orderBy("pid").toArrow()
    return np.stack([table.column(f"x{k}").to_numpy() for k in range(d)], axis=1), table.column("pid").to_numpy()
