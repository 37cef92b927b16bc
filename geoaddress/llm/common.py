"""Shared plumbing of the corpus operators: lineage cuts, byte-balanced batches, bounded word caches."""

from __future__ import annotations

import ctypes
import tempfile
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Texts handled at once inside a Python worker, in bytes. Bounds the worker's memory whatever the Arrow batch holds.
BATCH_BYTES = 4 << 20


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's ``spark.checkpoint.dir``.

    Only where that is unset (a single-machine session, as in tests) a folder of our own is made.
    """
    context = spark.sparkContext
    known = spark.conf.get("spark.checkpoint.dir", None)
    if known:
        if context.getCheckpointDir() is None:
            context.setCheckpointDir(known)
        return known
    if context.getCheckpointDir() is None:
        if not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="geoaddress-checkpoint-"))
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: later reads survive lost executors and don't repeat the work before it."""
    shared_dir(df.sparkSession)
    return df.checkpoint()


def texts_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Only the two columns an operator reads, so that the scan is pruned; a null text is an empty one."""
    return docs.select(F.col(id_col), F.coalesce(F.col(text_col), F.lit("")).alias(text_col))


def unused(df: DataFrame, name: str) -> str:
    """A column name like ``name`` that the table doesn't have."""
    known = {c.lower() for c in df.columns}
    while name.lower() in known:
        name += "_"
    return name


_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)


def hand_back() -> None:
    """Gives freed memory back to the system; the allocators of a worker would keep most of it beside the caches."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def by_bytes(batches: Iterator[pa.RecordBatch], column: int = 1, limit: int = BATCH_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of record batches that hold about ``limit`` bytes of text each, one row at least; freed memory is handed back after each batch."""
    for batch in batches:
        if batch.num_rows == 0:
            continue
        sizes = pc.binary_length(batch.column(column)).to_pylist()
        start = held = 0
        for row, size in enumerate(sizes):
            held += size or 0
            if held >= limit:
                yield batch.slice(start, row + 1 - start)
                start, held = row + 1, 0
        if start < batch.num_rows:
            yield batch.slice(start)
        hand_back()


_caches: dict[str, Callable[[], None]] = {}
_holder = ""


def claim(name: str, clear: Callable[[], None]) -> None:
    """Says that ``name`` uses its caches in this worker from now on; those of the operator before it are cleared.

    Python workers outlive their tasks, so without this a pipeline's worker would hold every operator's caches.
    """
    global _holder
    if _holder != name:
        for other in _caches.values():
            other()
        hand_back()
        _caches.clear()
        _caches[name] = clear
        _holder = name


class BoundedCache(dict):
    """A dict that makes and keeps missing values, if told how, and that ``room`` empties when it has grown past ``most`` entries.

    Values of keys longer than ``LONG_KEY`` are made anew each time, so that the entries' number bounds their bytes too.
    """

    LONG_KEY = 96

    def __init__(self, most: int, make: Callable | None = None):
        super().__init__()
        self.most, self.make = most, make

    def __missing__(self, key):
        if self.make is None:
            raise KeyError(key)
        value = self.make(key)
        if len(key) <= self.LONG_KEY:
            self[key] = value
        return value

    def room(self) -> None:
        if len(self) > self.most:
            self.clear()
