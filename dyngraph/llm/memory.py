"""Memory of Python workers: batches of bounded bytes, and what a task allocated given back to the system."""

from __future__ import annotations

import contextlib
import ctypes
import gc

import pyarrow as pa


@contextlib.contextmanager
def arrow_bytes(spark, limit: int):
    """Within it, Spark sends workers batches of about ``limit`` bytes, however long the rows are; a batch of one long row stays whole."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(limit))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def give_back() -> None:
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except OSError:  # another C library: nothing to trim
        pass


def lean(batches):
    """Batches of a task, and the memory back at its end."""
    try:
        yield from batches
    finally:
        give_back()
