"""Raw UTF-8 access to Arrow string columns for the vectorised kernels."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text that a kernel holds in numpy form at once.
SLICE_BYTES = 4 << 20


def utf8(column: pa.Array) -> tuple[bytes, np.ndarray]:
    """The column's bytes and its n + 1 offsets, starting at 0; a null is empty."""
    a = column.cast(pa.large_string()).fill_null("")
    if not len(a):
        return b"", np.zeros(1, np.int64)
    _, off, data = a.buffers()
    offs = np.frombuffer(off, np.int64)[a.offset : a.offset + len(a) + 1]
    return (bytes(memoryview(data)[offs[0] : offs[-1]]) if data else b""), offs - offs[0]


def text_slices(batch: pa.RecordBatch, column: str, budget: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, bytes, np.ndarray]]:
    """Cut a batch in runs of rows of about ``budget`` bytes; one row is never cut."""
    n = batch.num_rows
    if not n:
        return
    lengths = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0)).astype(np.int64)
    ends = np.cumsum(lengths)
    start = 0
    while start < n:
        base = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, base + budget, "right")))
        part = batch.slice(start, stop - start)
        yield (part, *utf8(part.column(column)))
        start = stop
