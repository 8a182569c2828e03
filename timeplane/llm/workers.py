"""What keeps worker processes small: Spark runs one task after the other in them, and allocators hold on to memory."""

from __future__ import annotations

import ctypes
import inspect
import time

import pyarrow as pa
from pyspark.sql import SparkSession

from timeplane.llm import textarrays as ta

#: Seconds between two returns of memory in functions that are called for each of many groups.
PAUSE = 0.5
_last = 0.0


def small_batches(spark: SparkSession, most: int = 8 << 20) -> None:
    """Texts travel to the workers in batches of a few megabytes, where the session has not set a bound below that.

    A batch is held several times over, by executor and worker. The setting is one that a running session may change.
    """
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    if int(spark.conf.get(name).rstrip("bB")) > most:
        spark.conf.set(name, str(most))


def give_back() -> None:
    """Tables that grow with slices go, and memory that is free inside the process returns to the system."""
    global _last
    if time.monotonic() - _last < PAUSE:
        return
    ta.forget_powers()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not this C library
        pass
    _last = time.monotonic()


def lean(run):
    """A function of batches (a generator), of a key and a group, or of a key and two groups, after which memory is given back."""
    if inspect.isgeneratorfunction(run):

        def stream(batches):
            try:
                yield from run(batches)
            finally:
                give_back()

        return stream

    def group(key, rows):
        try:
            return run(key, rows)
        finally:
            give_back()

    def two_groups(key, left, right):
        try:
            return run(key, left, right)
        finally:
            give_back()

    return two_groups if len(inspect.signature(run).parameters) == 3 else group
