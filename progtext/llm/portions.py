"""Small portions of Arrow batches, so that a worker's memory does not follow the session's batch size."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


def portions(batches: Iterator[pa.RecordBatch], column: int, rows: int = 1024, size: int = 1 << 21) -> Iterator[pa.RecordBatch]:
    """Slices of the batches with at most ``rows`` rows and, but for single longer texts, ``size`` bytes of text in ``column``.

    No row is left out, and the order stays. Freed memory is handed back at the end of a partition, as the worker lives on.
    """
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        a = 0
        while a < batch.num_rows:
            before = ends[a - 1] if a else 0
            b = min(max(a + 1, int(np.searchsorted(ends, before + size, side="right"))), a + rows, batch.num_rows)
            yield batch.slice(a, b - a)
            a = b
    release()


def release() -> None:
    """Hand freed memory back to the system, where the C library can."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)
