"""Helpers for operators that run over Arrow batches."""

from __future__ import annotations

import threading
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
import pyarrow.compute
from pyspark.sql import SparkSession

#: Bytes of text handled at once; a longer single text is a slice of its own.
SLICE_BYTES = 8 << 20


#: Bytes that a batch brings to a worker while an operator writes a table.
BATCH_BYTES = 8 << 20
_CONF = "spark.sql.execution.arrow.maxBytesPerBatch"
_LOCK = threading.Lock()
_WITHIN: list[str] = []


@contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """Batches of at most BATCH_BYTES, or of a row, until the last of those who want them has ended.

    The session's own setting, 64 MB unless set, is kept by the executor and
    the worker of each core at once; it comes back afterwards.
    """
    with _LOCK:
        _WITHIN.append(spark.conf.get(_CONF))
        if len(_WITHIN) == 1:
            spark.conf.set(_CONF, f"{BATCH_BYTES}b")
    try:
        yield
    finally:
        with _LOCK:
            before = _WITHIN[0]
            _WITHIN.pop()
            if not _WITHIN:
                spark.conf.set(_CONF, before)


def slices(batch: pa.RecordBatch, column: str, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows whose ``column`` holds about ``limit`` bytes."""
    lengths = batch.column(column).cast(pa.large_binary()).fill_null(b"")
    begin, size = 0, 0
    for row, n in enumerate(pa.compute.binary_length(lengths).to_pylist()):
        if size and size + n > limit:
            yield batch.slice(begin, row - begin)
            begin, size = row, 0
        size += n
    if begin < batch.num_rows:
        yield batch.slice(begin)


def utf8(batch: pa.RecordBatch, column: str) -> list[bytes | None]:
    """The column's texts as UTF-8 bytes, null as None."""
    return batch.column(column).cast(pa.large_binary()).to_pylist()
