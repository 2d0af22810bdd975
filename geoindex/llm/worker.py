"""Housekeeping of Python workers, which Spark keeps for many tasks of many stages.

Every Arrow function of the operators runs through :func:`arrow_map` or
:func:`grouped_arrow_map`: caches live as long as their stage, large blocks of
memory go back to the system when they are freed, and what a task leaves behind
is returned at its end.
"""

from __future__ import annotations

import ctypes
import functools
import itertools
import os
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

# glibc's numbers of three settings.
_M_TRIM_THRESHOLD, _M_MMAP_THRESHOLD, _M_ARENA_MAX = -1, -3, -8
#: blocks of at least so many bytes are mapped on their own; a group of so many is followed by a clean-up
MAPPED, LARGE_GROUP = 1 << 18, 8 << 20
#: bytes of an Arrow batch between JVM and worker, and the setting for it
BATCH_BYTES = 4 << 20
_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"

_numbers = itertools.count()
_state: dict = {"stage": None, "clear": []}


def at_stage_end(clear: Callable[[], None]) -> None:
    """Have ``clear`` called when this worker begins another function."""
    if clear not in _state["clear"]:
        _state["clear"].append(clear)


def _libc():
    try:
        libc = ctypes.CDLL(None)
        return libc if hasattr(libc, "malloc_trim") else None
    except OSError:
        return None


def begin(stage: str) -> None:
    if _state["stage"] is None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # the task has one core
        pa.set_memory_pool(pa.system_memory_pool())
        if libc := _libc():
            libc.mallopt(_M_ARENA_MAX, 1)
            libc.mallopt(_M_MMAP_THRESHOLD, MAPPED)
            libc.mallopt(_M_TRIM_THRESHOLD, MAPPED)
    elif _state["stage"] != stage:
        while _state["clear"]:
            _state["clear"].pop()()
    _state["stage"] = stage


def end() -> None:
    pa.default_memory_pool().release_unused()
    if libc := _libc():
        libc.malloc_trim(0)


def _small_batches(df: DataFrame) -> None:
    """Cap the Arrow batches of the session by bytes: a batch of 10,000 long texts would be held by JVM and worker at once."""
    conf = df.sparkSession.conf
    if conf.get(_BATCH, None) is not None and not conf.get(_BATCH) == str(BATCH_BYTES):
        conf.set(_BATCH, str(BATCH_BYTES))


def arrow_map(df: DataFrame, f: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema=None) -> DataFrame:
    """``df.mapInArrow`` with the housekeeping; ``schema`` is that of ``df`` if none is given."""
    stage = f"{f.__qualname__}-{next(_numbers)}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin(stage)
        try:
            yield from f(batches)
        finally:
            end()

    _small_batches(df)
    return df.mapInArrow(run, df.schema if schema is None else schema)


def grouped_arrow_map(df: DataFrame, keys: list[str], f: Callable[[pa.Table], pa.Table], schema) -> DataFrame:
    """``df.groupBy(keys).applyInArrow`` with the housekeeping."""
    stage = f"{f.__qualname__}-{next(_numbers)}"

    @functools.wraps(f)
    def run(table: pa.Table) -> pa.Table:
        begin(stage)
        out = f(table)
        if table.nbytes > LARGE_GROUP:
            end()
        return out

    return df.groupBy(*keys).applyInArrow(run, schema)
