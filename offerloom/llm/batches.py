"""Arrow batches of documents cut into runs of bounded bytes."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa


def runs(batches: Iterator[pa.RecordBatch], limit: int = 1 << 20, text: str = "text") -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """(rows, their texts as UTF-8; null is empty) with about ``limit`` bytes at most, a single longer text alone."""
    for batch in batches:
        column = batch.column(text).cast(pa.large_binary())
        texts = [x or b"" for x in column.to_pylist()]
        a = size = 0
        for b, t in enumerate(texts):
            if size and size + len(t) > limit:
                yield batch.slice(a, b - a), texts[a:b]
                a, size = b, 0
            size += len(t)
        if a < len(texts):
            yield batch.slice(a), texts[a:]


def listed(rows: list, kind: pa.DataType) -> pa.Array:
    """A list column from one numpy array a row."""
    import numpy as np

    ends = np.concatenate([[0], np.cumsum([len(r) for r in rows])]).astype(np.int32)
    flat = np.concatenate(rows) if rows else np.empty(0)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(flat, type=kind) if len(flat) else pa.array([], type=kind))
