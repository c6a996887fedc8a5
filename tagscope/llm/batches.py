"""Slices of Arrow batches with a bounded amount of text."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc


def by_bytes(batch: pa.RecordBatch, column: int, size: int = 1 << 20, rows: int = 4096) -> Iterator[pa.RecordBatch]:
    """Slices with not much more than ``size`` bytes in ``column``, at most ``rows`` rows, and one row at least."""
    lengths, begin, held = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_pylist(), 0, 0
    for i, length in enumerate(lengths):
        held += length
        if held >= size or i + 1 - begin >= rows or i + 1 == len(lengths):
            yield batch.slice(begin, i + 1 - begin)
            begin, held = i + 1, 0
