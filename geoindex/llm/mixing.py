"""Mixing sources to target weights by Pfair scheduling.

Each source is a periodic task whose documents form blocks; block j of a source
of weight w may run from slot floor(j/w) and must run by slot ceil((j+1)/w), and
earliest-deadline-first picks among the released blocks. The weights are the
targets themselves, as exact fractions, so no source is ever a whole block off
its target within a phase, however long the phase is. The state before a slot
is one count for each source: the driver goes through the slots (one for every
``block_docs`` documents) and keeps the counts at the start of every frame, and
the frames are played again side by side on the executors.
When a source has no blocks left the others share its weight in proportion and
a new phase begins; no document is dropped or repeated.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from fractions import Fraction
from math import lcm

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, grouped_rank, materialise
from .worker import arrow_map

#: documents of a block, and slots that one row of the plan stands for
BLOCK_DOCS = 32
FRAME = 1024


def whole_units(weights: list[float]) -> list[int]:
    """Whole numbers in exactly the proportion of the weights."""
    exact = [Fraction(float(w)) for w in weights]
    scale = lcm(*(w.denominator for w in exact))
    return [int(w * scale) for w in exact]


def pfair_order(shares: list[int], counts: list[int], begin: int) -> Iterator[int]:
    """The task of every slot from ``begin`` on, by earliest deadline first among released subtasks.

    Task k has weight shares[k] / sum(shares) and has run ``counts[k]`` times in the slots before.
    """
    total, counts = sum(shares), list(counts)
    waiting = [(counts[k] * total // a, k) for k, a in enumerate(shares) if a]
    heapq.heapify(waiting)
    ready: list[tuple[int, int]] = []
    t = begin
    while True:
        while waiting and waiting[0][0] <= t:
            _, k = heapq.heappop(waiting)
            heapq.heappush(ready, (-(-(counts[k] + 1) * total // shares[k]), k))
        _, k = heapq.heappop(ready)
        yield k
        counts[k] += 1
        heapq.heappush(waiting, (counts[k] * total // shares[k], k))
        t += 1


def pfair_frame(shares: list[int]) -> list[list[int]]:
    """Slots of every task in the first sum(shares) slots, after which the order repeats."""
    slots: list[list[int]] = [[] for _ in shares]
    for t, k in zip(range(sum(shares)), pfair_order(shares, [0] * len(shares), 0)):
        slots[k].append(t)
    return slots


def plan_phases(blocks: list[int], weights: list[float], frame: int = FRAME) -> list[dict]:
    """Phases between the ends of sources: first slot, length, per source its first and end block, and the blocks each has placed at the start of every frame."""
    units = whole_units(weights)
    left, done = list(blocks), [0] * len(blocks)
    begin, phases = 0, []
    while any(left):
        alive = [s for s, n in enumerate(left) if n]
        slots = max(frame, 2 * len(alive))
        counts, frames, length = [0] * len(alive), [], 0
        if len(alive) == 1:
            length = left[alive[0]]
            frames, counts = [[t] for t in range(0, length, slots)], [length]
        else:
            for k in pfair_order([units[s] for s in alive], counts, 0):
                if length % slots == 0:
                    frames.append(list(counts))
                counts[k] += 1
                length += 1
                if counts[k] == left[alive[k]]:
                    break
        tasks = []
        for s, n in zip(alive, counts):
            tasks.append({"source": s, "first": done[s], "end": done[s] + n})
            done[s] += n
            left[s] -= n
        phases.append({"begin": begin, "frame": slots, "length": length, "tasks": tasks, "frames": frames})
        begin += length
    return phases


def _seats(spark, phases: list[dict], units: list[int]) -> DataFrame:
    """(task, number, phase, slot) of all blocks: every frame is played again from the counts at its start."""
    rows = [
        (p, x["begin"], f * x["frame"], min(x["frame"], x["length"] - f * x["frame"]), [t["source"] for t in x["tasks"]], [t["first"] for t in x["tasks"]], counts)
        for p, x in enumerate(phases)
        for f, counts in enumerate(x["frames"])
    ]
    plan = spark.createDataFrame(rows, "phase int, begin long, start long, slots long, sources array<int>, first array<long>, counts array<long>")
    plan = plan.repartition(max(1, min(len(rows), 4 * spark.sparkContext.defaultParallelism)))

    def play(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in b.to_pylist():
                sources, at = r["sources"], [x + y for x, y in zip(r["first"], r["counts"])]
                task, number = [], []
                for _, k in zip(range(r["slots"]), pfair_order([units[s] for s in sources], r["counts"], r["start"])):
                    task.append(sources[k])
                    number.append(at[k])
                    at[k] += 1
                slot = r["begin"] + r["start"] + np.arange(r["slots"])
                yield pa.RecordBatch.from_arrays([pa.array(task, pa.int32()), pa.array(number, pa.int64()), pa.array(np.full(len(slot), r["phase"]), pa.int32()), pa.array(slot, pa.int64())], ["task", "number", "phase", "slot"])

    return arrow_map(plan, play, "task int, number long, phase int, slot long")


def mix_sources(docs: DataFrame, weights: dict | None = None, power: float = 0.5, block_docs: int = BLOCK_DOCS, frame: int = FRAME, seed: str = "mix") -> DataFrame:
    """Position of every document in the mix.

    ``weights`` maps sources to target weights; sources it does not name, or all
    of them if it is None, take (their number of documents) ** ``power``, scaled
    to the named ones. Every row is a document; returns for each: doc_id, source,
    block, phase, slot, position (and mark, if ``docs`` has a column named so). A
    null source is a source of its own; repeated rows and null doc_ids have
    places of their own. Weights must be positive; an empty table gives no rows;
    text and other columns are not read.
    """
    spark = docs.sparkSession
    own = ["doc_id", *[c for c in docs.columns if c == "mark"]]
    ranked, sizes = grouped_rank(materialise(docs.select(*own, "source"), "mix-rows"), ["source"], own, seed)
    names = sorted((g[0] for g in sizes), key=lambda s: (s is None, s or ""))
    count = np.array([sizes[(s,)] for s in names], float)
    target = count**power / max((count**power).sum(), 1)
    if weights:
        known = np.array([weights.get(s, np.nan) for s in names], float)
        target = np.where(np.isnan(known), target * np.nansum(known), known)
    if (target <= 0).any():
        raise ValueError("target weights must be positive")
    phases = plan_phases([-(-int(c) // block_docs) for c in count], target.tolist(), frame)
    seats = _seats(spark, phases, whole_units(target.tolist()))
    listed = spark.createDataFrame(list(enumerate(names)), "k int, s string")
    block = ranked.join(F.broadcast(listed), F.expr("source <=> s")).withColumn("block", F.floor(F.col("rank") / block_docs))
    placed = block.join(seats, F.expr("k = task AND block = number"))
    return placed.select(*own, "source", "block", "phase", "slot", (F.col("slot") * block_docs + F.col("rank") % block_docs).alias("position"))


def in_mixed_order(docs: DataFrame, place: str | None = None, **options) -> DataFrame:
    """The rows and columns of ``docs``, range-partitioned and sorted by their position in the mix, which is added as column ``place`` if that is named.

    Rows of equal doc_id, source and text share the first of their places. Null
    ids, sources and texts are values like others; no row is dropped.
    """
    none, doc, source, mark, at = (fresh(docs, c) for c in ("none", "doc", "source", "mark", "at"))
    text = F.col("text").cast("string")
    slim = docs.select(F.col("doc_id"), F.col("source").cast("string").alias("source"), F.xxhash64(text.isNull(), text).alias("mark"))
    found = mix_sources(slim, **options).groupBy("doc_id", "source", "mark").agg(F.min("position").alias(at))
    keys = lambda df, m: [F.coalesce(F.col("doc_id").cast("long"), F.lit(0)).alias(doc), (F.col("doc_id").isNull().cast("int") + 2 * F.col("source").isNull().cast("int")).alias(none), F.coalesce(F.col("source").cast("string"), F.lit("")).alias(source), m.alias(mark)]
    joined = docs.select("*", *keys(docs, F.xxhash64(text.isNull(), text))).join(found.select(*keys(found, F.col("mark")), at), [doc, none, source, mark], "left")
    extra = [F.col(at).alias(place)] if place else []
    return joined.orderBy(at, doc, mark).select(*[F.col(c) for c in docs.columns], *extra)
