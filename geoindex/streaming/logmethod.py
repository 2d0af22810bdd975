"""The logarithmic method: a growing point set kept as static blocks of doubling size.

Arriving points are carried like a binary counter: two blocks of one size merge
into the next size, whose static index is built anew. A query asks every block,
of which there are at most log n.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

#: points of a segment that is looked through without further cuts
LEAF = 8


def carry(digits: list[int], arrivals: int) -> list[int]:
    """Sizes present after more arrivals: the ones of the binary number, smallest first."""
    total = sum(1 << k for k in digits) + arrivals
    return [k for k in range(total.bit_length()) if total >> k & 1]


class StaticBlock:
    """A kd index in the order of its points: the middle point of a segment parts the others along one axis, and both sides are segments."""

    def __init__(self, pid: np.ndarray, x: np.ndarray):
        self.pid, self.x = pid, x

    @classmethod
    def build(cls, pid: np.ndarray, x: np.ndarray) -> StaticBlock:
        order, todo = np.arange(len(pid)), [(0, len(pid), 0)]
        while todo:
            a, b, axis = todo.pop()
            if b - a > LEAF:
                middle = (b - a) // 2
                order[a:b] = order[a:b][np.argpartition(x[order[a:b], axis], middle)]
                todo += [(a, a + middle, (axis + 1) % x.shape[1]), (a + middle + 1, b, (axis + 1) % x.shape[1])]
        return cls(pid[order], x[order])

    def to_bytes(self) -> bytes:
        return self.pid.astype("<i8").tobytes() + self.x.astype("<f8").tobytes()

    @classmethod
    def from_bytes(cls, data: bytes, d: int) -> StaticBlock:
        n = len(data) // (8 + 8 * d)
        return cls(np.frombuffer(data, "<i8", n), np.frombuffer(data, "<f8", n * d, 8 * n).reshape(n, d))

    def within(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """pids of the points in the closed box."""
        found, todo = [np.zeros(0, np.int64)], [(0, len(self.pid), 0)]
        while todo:
            a, b, axis = todo.pop()
            if b - a <= LEAF:
                found.append(self.pid[a:b][((self.x[a:b] >= lo) & (self.x[a:b] <= hi)).all(axis=1)])
                continue
            middle = a + (b - a) // 2
            cut, after = self.x[middle, axis], (axis + 1) % self.x.shape[1]
            if ((self.x[middle] >= lo) & (self.x[middle] <= hi)).all():
                found.append(self.pid[middle : middle + 1])
            if lo[axis] <= cut:
                todo.append((a, middle, after))
            if hi[axis] >= cut:
                todo.append((middle + 1, b, after))
        return np.concatenate(found)

    def nearest(self, q: np.ndarray, best: tuple[float, int] = (float("inf"), -1)) -> tuple[float, int]:
        """(squared distance, pid) of the nearest point, or ``best`` if that is nearer."""
        todo = [(0, len(self.pid), 0, 0.0)]
        while todo:
            a, b, axis, least = todo.pop()
            if least > best[0]:
                continue
            if b - a <= LEAF:
                d2 = ((self.x[a:b] - q) ** 2).sum(axis=1)
                best = min([best, *zip(d2.tolist(), self.pid[a:b].tolist())])
                continue
            middle = a + (b - a) // 2
            gap, after = float(q[axis] - self.x[middle, axis]), (axis + 1) % self.x.shape[1]
            best = min(best, (float(((self.x[middle] - q) ** 2).sum()), int(self.pid[middle])))
            sides = [(a, middle, after, max(least, gap * gap) if gap > 0 else least), (middle + 1, b, after, max(least, gap * gap) if gap < 0 else least)]
            todo += sides if gap > 0 else sides[::-1]
        return best


def insert(blocks: dict[int, StaticBlock], pid: np.ndarray, x: np.ndarray) -> set[int]:
    """Carry points into the blocks, in order; returns the levels whose blocks are new.

    Blocks that would merge again within the same call are not built in between.
    """
    parts: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
    at = 0
    while at < len(pid):
        # the largest aligned run of arrivals that a counter at this value adds as one block
        total = sum(1 << k for k in {*blocks, *parts})
        level = (len(pid) - at).bit_length() - 1
        if total:
            level = min(level, (total & -total).bit_length() - 1)
        run = [(pid[at : at + (1 << level)], x[at : at + (1 << level)])]
        at += 1 << level
        while level in blocks or level in parts:
            old = blocks.pop(level, None)
            run = (parts.pop(level) if old is None else [(old.pid, old.x)]) + run
            level += 1
        parts[level] = run
    for level, run in parts.items():
        blocks[level] = StaticBlock.build(*(np.concatenate(v) for v in zip(*run)))
    return set(parts)


def ask_within(blocks: dict[int, StaticBlock], lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """pids of all points in the box, from every block."""
    return np.concatenate([np.zeros(0, np.int64), *(b.within(lo, hi) for b in blocks.values())])


def ask_nearest(blocks: dict[int, StaticBlock], q: np.ndarray) -> tuple[float, int]:
    """(squared distance, pid) of the nearest of all points; (inf, -1) if there is none."""
    best = (float("inf"), -1)
    for level in sorted(blocks, reverse=True):
        best = blocks[level].nearest(q, best)
    return best


def block_sizes(events: DataFrame, key: str) -> DataFrame:
    """Sizes only: (key, level, size) of the blocks each key ends with, from the binary digits of the counts."""
    total = events.where(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("_n"))
    levels = total.select(key, "_n", F.explode(F.sequence(F.lit(0), F.length(F.bin("_n")) - 1)).alias("level"))
    return levels.where("getbit(_n, level) = 1").select(key, F.col("level").cast("int").alias("level"), F.pow(F.lit(2.0), F.col("level")).cast("long").alias("size"))


def block_answers(points: DataFrame, key: str, box: list[tuple[float, float]]) -> DataFrame:
    """Batch form: the points (pid, x0, x1, ...) of every key are carried into blocks in pid order and the box is asked of all of them.

    Returns (key, level, size, hits) by block. Points without key or with a null coordinate have no place in an index.
    """
    xs = [f"x{k}" for k in range(len(box))]
    lo, hi = np.array(box, float).T

    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by("pid")
        blocks: dict[int, StaticBlock] = {}
        insert(blocks, group.column("pid").to_numpy(), np.stack([group.column(c).to_numpy() for c in xs], axis=1))
        levels = sorted(blocks)
        owner = group.column(key).slice(0, 1).to_pylist() * len(levels)
        return pa.table({key: pa.array(owner, group.schema.field(key).type), "level": pa.array(levels, pa.int32()), "size": pa.array([len(blocks[k].pid) for k in levels], pa.int64()), "hits": pa.array([len(blocks[k].within(lo, hi)) for k in levels], pa.int64())})

    whole = points.select(key, "pid", *xs).dropna()
    return whole.groupBy(key).applyInArrow(run, f"`{key}` {dict(points.dtypes)[key]}, level int, size long, hits long")


class LogMethod(StatefulProcessor):
    """State by key: the blocks, each with its points in the order of its index.

    Rows with a qid are boxes (lo0, hi0, ...) and are asked of all points up to
    and with their micro-batch; the other rows are points (pid, x0, ...).
    Emits (user_id, qid, pid) of every hit.
    """

    def __init__(self, d: int):
        self.d = d

    def init(self, handle: StatefulProcessorHandle) -> None:
        self._blocks = handle.getMapState("blocks", "level int", "points binary")

    def handleInputRows(self, key: Any, rows: Iterator[pd.DataFrame], timerValues: Any) -> Iterator[pd.DataFrame]:
        axes = range(self.d)
        all_rows = pd.concat(list(rows))
        asked = all_rows["qid"].notna()
        blocks = {k[0]: StaticBlock.from_bytes(bytes(v[0]), self.d) for k, v in self._blocks.iterator()}
        new = all_rows[~asked].dropna(subset=["pid", *[f"x{k}" for k in axes]]).sort_values("pid")
        if len(new):
            before = set(blocks)
            built = insert(blocks, new["pid"].to_numpy(np.int64), new[[f"x{k}" for k in axes]].to_numpy(float))
            for level in before - set(blocks):
                self._blocks.removeKey((level,))
            for level in built:
                self._blocks.updateValue((level,), (blocks[level].to_bytes(),))
        for _, q in all_rows[asked].iterrows():
            hits = ask_within(blocks, *(np.array([q[f"{side}{k}"] for k in axes], float) for side in ("lo", "hi")))
            yield pd.DataFrame({"user_id": [key[0]] * len(hits), "qid": [int(q["qid"])] * len(hits), "pid": hits})

    def close(self) -> None:
        pass


class NearestSoFar(StatefulProcessor):
    """State by query: the best distance and point among all points seen."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self._best = handle.getValueState("best", "d2 double, pid long")

    def handleInputRows(self, key: Any, rows: Iterator[pd.DataFrame], timerValues: Any) -> Iterator[pd.DataFrame]:
        best = self._best.get() if self._best.exists() else (float("inf"), -1)
        for x in rows:
            for d2, pid in zip(x["d2"], x["pid"]):
                best = min(best, (float(d2), int(pid)))
        self._best.update(best)
        yield pd.DataFrame({"qid": [key[0]], "d2": [best[0]], "pid": [best[1]]})

    def close(self) -> None:
        pass


def stream_answers(rows: DataFrame, d: int) -> DataFrame:
    """Hits of a stream of points and boxes by user_id; see :class:`LogMethod` for the columns."""
    return rows.groupBy("user_id").transformWithStateInPandas(LogMethod(d), "user_id long, qid long, pid long", "Append", "None")


def stream_nearest(pairs: DataFrame) -> DataFrame:
    """Running nearest point of every query over a stream of (qid, pid, d2)."""
    return pairs.groupBy("qid").transformWithStateInPandas(NearestSoFar(), "qid long, d2 double, pid long", "Update", "None")
