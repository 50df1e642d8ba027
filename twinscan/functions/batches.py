"""Arrow batches of bounded size."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of data that one step of a scan holds as Python objects.
STEP_BYTES = 8 << 20


def by_bytes(batches: Iterator[pa.RecordBatch], column: int, most: int = STEP_BYTES) -> Iterator[pa.RecordBatch]:
    """The same rows in slices of at most ``most`` bytes of a binary column, one row at least."""
    for b in batches:
        if not b.num_rows:
            continue
        at = b.column(column)
        ends = np.frombuffer(at.buffers()[1], np.int64 if pa.types.is_large_binary(at.type) else np.int32)[at.offset : at.offset + len(at) + 1].astype(np.int64)
        row = 0
        while row < b.num_rows:
            stop = max(row + 1, int(np.searchsorted(ends, ends[row] + most, side="right")) - 1)
            yield b.slice(row, stop - row)
            row = stop
