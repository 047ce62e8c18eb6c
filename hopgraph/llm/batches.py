"""Arrow batches between Spark and Python: their bound in bytes, and what a worker gives back after a task."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame

SETTING = "spark.sql.execution.arrow.maxBytesPerBatch"
#: Both sides hold a few batches a task outside the heap, so a batch of whole texts is bounded in bytes, not only in rows.
BATCH_BYTES = 1 << 20


def bounded(df: DataFrame) -> DataFrame:
    """`df`, in whose session Arrow batches hold BATCH_BYTES at most from now on (or less, if set so).

    The setting is one that a running session may change; plans read it when they are made, so it stays.
    """
    conf = df.sparkSession.conf
    now = conf.get(SETTING)
    if not (now.isdigit() and int(now) <= BATCH_BYTES):
        conf.set(SETTING, str(BATCH_BYTES))
    return df


def slices(batch: pa.RecordBatch, rows: int) -> Iterator[pa.RecordBatch]:
    """The batch in parts of at most `rows` rows."""
    for at in range(0, batch.num_rows, rows):
        yield batch.slice(at, rows)


@cache
def _trim():
    try:
        return ctypes.CDLL(None).malloc_trim
    except (AttributeError, OSError):  # another C library
        return lambda _keep: 0


def release() -> None:
    """Give free memory back to the system at the end of a task, as idle workers keep theirs while other stages run."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    _trim()(0)


def trimmed(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """`run` for mapInArrow, with `release` after the last batch."""

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        release()

    return whole
