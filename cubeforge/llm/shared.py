"""Storage and Arrow helpers that the operators of this subpackage have in common."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from cubeforge.sources.store import discard, shared_dir
from cubeforge.sources.store import kept as stored


__all__ = ["as_bytes", "bounded_batches", "discard", "free_name", "pieces", "released", "shared_dir", "slices", "stored"]


def released(*frames: DataFrame) -> None:
    """Delete ``stored`` frames that nothing reads any more, and have Spark delete the shuffle files of finished steps.

    Spark deletes a shuffle's files when the driver's collector finds its plan unused, which may else be long after the step.
    """
    for df in frames:
        discard(df)
    if session := SparkSession.getActiveSession():
        session.sparkContext._jvm.System.gc()


def bounded_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Send at most so many rows at a time to Python workers: 10,000 whole texts are some hundred MB on either side."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= rows:
        spark.conf.set(key, rows)


def free_name(df: DataFrame, wish: str) -> str:
    """A column name that ``df`` does not have."""
    taken = {c.lower() for c in df.columns}
    while wish.lower() in taken:
        wish += "_"
    return wish


def slices(batch: pa.RecordBatch, column: int, limit: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows of which a string column has about ``limit`` bytes."""
    lo = 0
    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64) if batch.num_rows else np.zeros(0, np.int64)
    upto = np.cumsum(size)
    while lo < batch.num_rows:
        hi = max(lo + 1, int(np.searchsorted(upto, (upto[lo - 1] if lo else 0) + limit, "right")))
        yield batch.slice(lo, hi - lo)
        lo = hi


def as_bytes(column: pa.Array) -> pa.Array:
    """A string column as UTF-8 bytes without a copy; nulls become empty."""
    if pa.types.is_null(column.type):
        return pa.array([b""] * len(column), pa.binary())
    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    column = column.cast(kind)
    return column.fill_null(b"") if column.null_count else column


def pieces(column: pa.Array, limit: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cut a string column into runs of rows of about ``limit`` bytes.

    Yields first row, last row + 1, the rows' bytes and their n + 1 offsets. Temporary arrays of the
    kernels are a small multiple of a run, so memory follows ``limit`` or the longest single text.
    """
    column = as_bytes(column)
    if not len(column):
        return
    width = np.int64 if pa.types.is_large_binary(column.type) else np.int32
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, width, len(column) + 1, column.offset * np.dtype(width).itemsize).astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < len(column):
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        hi = min(hi, len(column))
        yield lo, hi, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi
