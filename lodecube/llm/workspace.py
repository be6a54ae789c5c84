"""Working tables of the corpus operators: the library's, and Arrow batches fit for whole texts."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import SparkSession

from ..plans.workspace import BATCH, materialize, new_path, shared_dir

__all__ = ["keeping", "materialize", "new_path", "shared_dir", "text_batches", "tidy"]

_kept: dict[str, Callable[[], None]] = {}  # how to drop what this process keeps between tasks, by operator


def text_batches(spark: SparkSession, rows: int = 1024) -> None:
    """Arrow batches of whole texts: few rows each, so that long texts don't fill a worker. A run-time setting."""
    if int(spark.conf.get(BATCH)) > rows:
        spark.conf.set(BATCH, str(rows))


def keeping(operator: str, drop: Callable[[], None]) -> None:
    """From now on this process keeps something between tasks of ``operator``; ``drop`` lets go of it."""
    _kept[operator] = drop


def begin_task(operator: str) -> None:
    """Drops what was kept for other operators: workers are reused, and a pipeline's stages would add up in them."""
    others = [k for k in _kept if k != operator]
    for k in others:
        _kept.pop(k)()
    if others:
        give_back()


def give_back() -> None:
    """Freed memory goes back to the system; an idle worker would hold it."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if trim:
        trim(0)


def tidy(operator: str, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run`` for mapInArrow, with the worker's memory tidied before and after it."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin_task(operator)
        try:
            yield from run(batches)
        finally:
            give_back()

    return task
