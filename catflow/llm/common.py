"""What the text operators share: reading tables, cutting lineage, worker paths and byte arithmetic."""

from __future__ import annotations

import ctypes
import sys
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.sources import tables
from catflow.sources.tables import load, settle, shared_dir  # noqa: F401

#: Bytes of text worked on at once inside a Python worker.
SLAB = 1 << 19
#: Bytes of rows that Spark hands to a Python worker at once (a longer row stands alone).
BATCH = 4 << 20

table = load  # by Spark's own reader, so the folder may be in any store


def ship(spark) -> None:
    """Let Python workers import this package, and keep the batches that they get, and Spark's buffers for them, small."""
    tables.ship(spark)
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH))


def _trim() -> None:
    """Give freed memory back to the system, so that workers waiting for their next task stay small."""
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux" and (trim := getattr(ctypes.CDLL(None), "malloc_trim", None)):
        trim(0)


def lean(run: Callable) -> Callable:
    """A function over record batches that trims its worker's memory at the end of each task."""

    def trimmed(batches):
        try:
            yield from run(batches)
        finally:
            _trim()

    return trimmed


def map_batches(df: DataFrame, fn: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """mapInArrow with one call of `fn` per record batch."""
    ship(df.sparkSession)

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                yield from fn(batch)

    return df.mapInArrow(lean(run), schema)


def slabs(sizes: np.ndarray, limit: int = SLAB) -> Iterator[tuple[int, int]]:
    """Cut rows into consecutive ranges of about `limit` bytes (a longer row stands alone)."""
    start, total = 0, 0
    for i, n in enumerate(sizes.tolist()):
        if i > start and total + n > limit:
            yield start, i
            start, total = i, 0
        total += n
    if start < len(sizes):
        yield start, len(sizes)


def utf8_column(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column (null: empty) and the n+1 offsets of its rows, without copies per row."""
    column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
    if column.null_count:
        column = column.fill_null("")
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw, offsets


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words (finaliser with two odd multipliers)."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x9E3779B97F4A7C15)
    x = x ^ (x >> np.uint64(29))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


def as_long(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def fold(column: str, modulus: int):
    """crc32 of the id as text, mod `modulus`."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % F.lit(modulus)
