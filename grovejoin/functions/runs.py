"""Runs of equal keys in sorted rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa


def _keys(batch: pa.RecordBatch, keys: int) -> list[np.ndarray]:
    out = []
    for column in batch.columns[:keys]:
        if column.null_count:
            out.append(column.is_null().to_numpy(zero_copy_only=False))
            column = column.fill_null(0)
        else:
            out.append(np.zeros(len(column), bool))
        out.append(column.to_numpy(zero_copy_only=False))
    return out


def _starts(batch: pa.RecordBatch, keys: int) -> np.ndarray:
    new = np.ones(batch.num_rows, bool)
    new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in _keys(batch, keys)])
    return np.flatnonzero(new)


def whole_runs(batches: Iterator[pa.RecordBatch], keys: int = 1) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
    """Rows sorted by their first columns (whole numbers or null), so that no run of equal keys is torn, and where each run begins. Only a run that may go on is held back."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        last = int(_starts(batch, keys)[-1])
        same = held and all(a[0] == b[0] for a, b in zip(_keys(held[0].slice(0, 1), keys), _keys(batch.slice(0, 1), keys), strict=True))
        if last == 0 and (same or not held):
            held.append(batch)
            continue
        whole = pa.concat_batches([*held, batch.slice(0, last)])
        yield whole, _starts(whole, keys)
        held = [batch.slice(last)]
    if held:
        whole = pa.concat_batches(held)
        yield whole, _starts(whole, keys)
