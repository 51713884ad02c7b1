"""Small helpers for ``mapInArrow`` functions."""

from __future__ import annotations

import gc
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


_OWNER: list = [None, None]


def claim(name: str, release: Callable[[], object] = lambda: None) -> None:
    """What an operator remembers in a worker goes when another operator starts there; workers outlive stages."""
    if _OWNER[0] != name:
        if _OWNER[1] is not None:
            _OWNER[1]()
            gc.collect()
            pa.default_memory_pool().release_unused()
        _OWNER[:] = [name, release]


def slices(batches: Iterator[pa.RecordBatch], rows: int = 1024) -> Iterator[pa.RecordBatch]:
    """Batches of at most ``rows`` rows, so that a function's own lists stay small."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def texts(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """The UTF-8 bytes of a string column, null as empty."""
    return [x or b"" for x in batch.column(name).cast(pa.binary()).to_pylist()]


def slices_of_bytes(batches: Iterator[pa.RecordBatch], name: str, size: int = 3_000_000) -> Iterator[pa.RecordBatch]:
    """Batches whose texts have about ``size`` bytes, or one row."""
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(name)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        at = 0
        while at < batch.num_rows:
            before = int(ends[at - 1]) if at else 0
            stop = max(at + 1, int(np.searchsorted(ends, before + size, side="right")))
            yield batch.slice(at, stop - at)
            at = stop
