"""What Python workers hold.

Spark keeps its workers for the next task, and what a task has freed stays in the worker's allocators unless it is given back; the executor's limit
counts it beside the JVM's heap.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import SparkSession

#: Spark's setting of the rows that a worker gets at once, and rows of whole texts: at Spark's own 10,000 the JVM and the worker each hold a batch of
#: tens of MB several times.
ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"
TEXTS_AT_ONCE = 1000
#: Rows without texts.
ROWS_AT_ONCE = 10_000


def free() -> None:
    """Gives what is freed back to the system: Arrow's pool, and the C allocator's where it has a way (glibc)."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def freeing(run: Callable) -> Callable:
    """``run`` over a task's batches, with ``free`` at the task's end."""

    def task(batches):
        try:
            yield from run(batches)
        finally:
            free()

    return task


def at_once(spark: SparkSession, rows: int) -> None:
    """From here on the session's workers get ``rows`` rows at once. Results don't depend on it."""
    spark.conf.set(ROWS, rows)
