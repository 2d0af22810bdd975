"""Samples that are epsilon-approximations: randomised with restarts, and deterministic by merging and thinning."""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import materialise
from .trees import KdTree, id_hash


def hash_below(p: float, seed: int, *cols: str):
    """Bernoulli choice from a hash of the point id: stable under retries and any placement."""
    return F.pmod(F.xxhash64(F.lit(seed), *cols), F.lit(1 << 30)) < F.lit(math.ceil(min(1.0, p) * (1 << 30)))


def sample_bernoulli(points: DataFrame, r: int, n: int, c: float = 8.0, seed: int = 42, max_restarts: int = 8) -> tuple[DataFrame, int, int]:
    """Sample of about c r^2 ln n points, redrawn while its size is outside [1/2, 2] times that.

    Returns the sample, its size and the number of restarts. A set of no more
    points than asked for is taken whole.
    """
    total = points.count()
    want = c * r * r * math.log(max(2, n))
    if want >= total:
        return points, total, 0
    for attempt in range(max_restarts + 1):
        sample = points.where(hash_below(want / total, seed + attempt, "pid"))
        size = sample.count()
        if want / 2 <= size <= 2 * want:
            return sample, size, attempt
    raise RuntimeError(f"no sample of the wanted size in {max_restarts} restarts")


def halve_cells(x: np.ndarray, h: np.ndarray, w: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Thin to at most ``size`` weighted points: one of every equal-weight median cell, with the cell's weight."""
    if len(x) <= size:
        return np.arange(len(x)), w
    tree = KdTree.build(x, h, x.min(0), x.max(0), 1, max_levels=max(0, int(math.log2(size))), weight=w)
    leaf = tree.assign(x, h)
    order = np.lexsort((h, leaf))
    first = np.append(True, np.diff(leaf[order]) != 0)
    total = np.add.reduceat(w[order], np.flatnonzero(first))
    return order[first], total


def thin_interval(x: np.ndarray, h: np.ndarray, w: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """One dimension: the points at the middles of ``size`` equal shares of the weight in sorted order, each with a share."""
    if len(x) <= size:
        return np.arange(len(x)), w
    order = np.lexsort((h, x[:, 0]))
    run = np.cumsum(w[order])
    marks = (np.arange(size) + 0.5) * run[-1] / size
    pick = np.searchsorted(run, marks)
    at, count = np.unique(pick, return_counts=True)
    return order[at], count * run[-1] / size


def halve_low_discrepancy(x: np.ndarray, w: np.ndarray, ranges: Sequence[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Keep one point of each neighbouring pair so that no test box gains or loses much.

    Signs are chosen pair by pair to lower the sum over boxes of cosh of the
    running discrepancy (the method of conditional expectations). Returns the
    kept rows; an odd last point is kept.
    """
    order = np.lexsort(x.T[::-1])
    inside = np.stack([((x >= lo) & (x <= hi)).all(1) for lo, hi in ranges]).astype(float) if len(ranges) else np.zeros((0, len(x)))
    state, kept = np.zeros(len(inside)), []
    scale = math.sqrt(2 * math.log(2 * max(1, len(inside))) / max(1, len(x)))
    for a, b in zip(order[0::2], order[1::2]):
        step = inside[:, a] * w[a] - inside[:, b] * w[b]
        up, down = np.cosh(scale * (state + step)).sum(), np.cosh(scale * (state - step)).sum()
        state = state + step if up <= down else state - step
        kept.append(a if up <= down else b)
    return np.array(kept + ([order[-1]] if len(order) % 2 else []), np.int64)


def sample_deterministic(points: DataFrame, d: int, size: int, fanout: int = 4, parts: int | None = None, kernel: str = "cells") -> DataFrame:
    """(pid, x0.., w): thin every partition to ``size`` weighted points, then merge and thin ``fanout`` groups a level.

    Weights make the union exact however uneven the partitions are; all error
    comes from thinning. The result depends on the points and on how they are
    dealt to ``parts`` partitions (by hash of pid), not on a seed or placement.
    """
    thin = {"cells": halve_cells, "interval": thin_interval}[kernel]
    parts = parts or int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    xs = [f"x{k}" for k in range(d)]
    schema = "grp int, pid long, " + ", ".join(f"{c} double" for c in xs) + ", w double"

    def reduce(table: pa.Table) -> pa.Table:
        x = np.stack([table.column(c).to_numpy() for c in xs], axis=1)
        pid, w = table.column("pid").to_numpy(), table.column("w").to_numpy()
        order = np.argsort(pid, kind="stable")
        x, pid, w = x[order], pid[order], w[order]
        keep, weight = thin(x, id_hash(pid), w, size)
        cols = {"grp": table.column("grp").to_numpy()[: len(keep)], "pid": pid[keep]} | {c: x[keep, k] for k, c in enumerate(xs)} | {"w": weight.astype(float)}
        return pa.table({k: pa.array(v, pa.int32() if k == "grp" else None) for k, v in cols.items()})

    dealt = points.select(F.pmod(F.xxhash64("pid"), F.lit(parts)).cast("int").alias("grp"), "pid", *xs, F.lit(1.0).alias("w"))
    level = dealt.groupBy("grp").applyInArrow(reduce, schema)
    while parts > 1:
        level = level.withColumn("grp", F.floor(F.col("grp") / fanout).cast("int")).groupBy("grp").applyInArrow(reduce, schema)
        parts = -(-parts // fanout)
    return level.drop("grp")


def approximation_error(points: DataFrame, sample: DataFrame, ranges: DataFrame, d: int) -> DataFrame:
    """Per range (range_id, lo0, hi0, ...): its fraction of the points, its weighted fraction of the sample, and the difference."""
    hit = " AND ".join(f"x{k} BETWEEN lo{k} AND hi{k}" for k in range(d))
    if "w" not in sample.columns:
        sample = sample.withColumn("w", F.lit(1.0))

    def fraction(df: DataFrame, name: str) -> DataFrame:
        grid = df.crossJoin(F.broadcast(ranges)).groupBy("range_id").agg((F.sum(F.when(F.expr(hit), F.col("w")).otherwise(0.0)) / F.sum("w")).alias(name))
        return grid

    p = fraction(points.withColumn("w", F.lit(1.0)), "frac_p")
    return p.join(fraction(sample, "frac_s"), "range_id").withColumn("err", F.abs(F.col("frac_p") - F.col("frac_s")))


class PartitionGuard:
    """Preconditions of a partition: at most sqrt(s) cells, no more cells than machines, no cell far over its share."""

    def __init__(self, cells: int, machines: int, s: int):
        self.cells, self.machines, self.s = cells, machines, s

    def check(self, counts: dict[int, int] | None = None, factor: float = 2.0) -> list[str]:
        found = []
        if self.cells > math.sqrt(self.s):
            found.append(f"{self.cells} cells exceed sqrt(s) = {math.sqrt(self.s):.0f}")
        if self.cells > self.machines:
            found.append(f"{self.cells} cells exceed {self.machines} machines")
        if counts and max(counts.values()) > factor * sum(counts.values()) / self.cells:
            found.append("a cell holds more than its share")
        return found


def machine_shares(counts: dict[int, int], machines: int, share: str = "proportional") -> dict[int, tuple[int, int]]:
    """(first machine, number of machines) of every cell in contiguous groups; every cell with points has at least one."""
    cells = sorted(counts)
    if share == "equal":
        width = {c: max(1, machines // max(1, len(cells))) for c in cells}
    elif share == "proportional":
        from .shares import largest_remainder

        got = largest_remainder([counts[c] for c in cells], machines)
        width = dict(zip(cells, got))
    else:
        raise ValueError("share is proportional or equal")
    out, at = {}, 0
    for c in cells:
        out[c] = (at, width[c])
        at += width[c]
    return out


def partition_by_cells(points: DataFrame, machines: int, share: str = "proportional", parts: int | None = None) -> DataFrame:
    """Give points with a column ``cell`` a machine ``part_id``: each cell has machines of its own, evenly filled.

    A point's rank in its cell is the count of the cell's points on source
    machines before its own plus its place there; rank * machines / points picks
    the machine inside the cell's contiguous group. Source machines are fixed by
    a written table, so a retry cannot change the ranks.
    """
    from pyspark.sql import Window

    spark = points.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    fixed = materialise(points.withColumn("_source", F.pmod(F.xxhash64("pid"), F.lit(parts)).cast("int")), "cells")
    counted = fixed.groupBy("_source", "cell").count()
    before = Window.partitionBy("cell").orderBy("_source").rowsBetween(Window.unboundedPreceding, -1)
    starts = counted.withColumn("_start", F.coalesce(F.sum("count").over(before), F.lit(0))).drop("count")
    totals = {r["cell"]: r["n"] for r in counted.groupBy("cell").agg(F.sum("count").alias("n")).collect()}
    plan = [(c, first, width, totals[c]) for c, (first, width) in machine_shares(totals, machines, share).items()]
    groups = spark.createDataFrame(plan, "cell long, _first long, _width long, _n long")
    local = F.row_number().over(Window.partitionBy("_source", "cell").orderBy("pid")) - 1
    ranked = fixed.withColumn("_local", local).join(starts, ["_source", "cell"]).join(F.broadcast(groups), "cell")
    target = F.col("_first") + F.expr("(_start + _local) * _width div _n")
    return ranked.select(*points.columns, target.cast("int").alias("part_id"))
