"""Small helpers for Arrow batches of texts."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import SparkSession

#: Texts are worked on in runs of about so many bytes, so memory does not follow the batch size of the session.
RUN_BYTES = 1 << 20


#: Bytes of an Arrow batch that Spark sends to Python; texts differ in length by orders of magnitude, so rows are no bound.
BATCH_BYTES = 4 << 20


def bounded_batches(spark: SparkSession) -> None:
    """Bound what travels to Python at once, for this session from now on; a lower bound that is set stays."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    if int(str(spark.conf.get(name)).removesuffix("b") or 0) > BATCH_BYTES:
        spark.conf.set(name, f"{BATCH_BYTES}b")


def brief_shuffles(spark: SparkSession) -> None:
    """Let the files of a shuffle go when the query that made them ends, for this session from now on.

    What a later step reads stands in the shared folder by then; within a query lost files are made anew.
    """
    spark.conf.set("spark.sql.classic.shuffleDependency.fileCleanup.enabled", "true")


@cache
def _trim():
    return getattr(ctypes.CDLL(None), "malloc_trim", None)


def give_back() -> None:
    """Return freed memory to the system: workers live on between tasks and share the executor's memory with the JVM."""
    pa.default_memory_pool().release_unused()
    if trim := _trim():
        trim(0)


def runs(batch: pa.RecordBatch, column: str, limit: int = RUN_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows with about ``limit`` bytes in ``column``, one row at least."""
    if batch.num_rows == 0:
        return
    sizes = pc.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False)
    run = (np.cumsum(sizes) - sizes) // limit
    cuts = [0, *(np.flatnonzero(np.diff(run)) + 1).tolist(), batch.num_rows]
    for a, b in zip(cuts, cuts[1:]):
        yield batch.slice(a, b - a)
    give_back()


def utf8(batch: pa.RecordBatch, column: str) -> list[bytes]:
    """The column's texts as UTF-8 bytes; null is the empty text."""
    col = batch.column(column)
    kind = pa.large_binary() if pa.types.is_large_string(col.type) else pa.binary()
    return [b or b"" for b in col.cast(kind).to_pylist()]
