"""Bounds on what one Arrow batch of texts holds, in the JVM and in a Python worker."""

from __future__ import annotations

import ctypes
import gc

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

ROWS, BYTES = 2_000, 8 << 20


def small_batches(spark: SparkSession) -> None:
    """Lower the session's runtime limits for Arrow batches to at most ``ROWS`` rows and ``BYTES`` bytes; smaller limits stay."""
    for key, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", ROWS), ("spark.sql.execution.arrow.maxBytesPerBatch", BYTES)):
        now = int(str(spark.conf.get(key)).rstrip("bB"))
        if now <= 0 or now > most:
            spark.conf.set(key, str(most))


def tidy() -> None:
    """Give freed memory back to the system, so that idle workers stay small."""
    pa.default_memory_pool().release_unused()
    gc.collect(0)
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass


def text_udf(result: str):
    """An Arrow UDF that the optimizer leaves in place.

    Filters and joins on its result would otherwise be copied below other operators, and the Python code with them, to run twice.
    """
    return lambda f: F.arrow_udf(f, result).asNondeterministic()
