"""Vectors in Arrow batches, and work on the runs of equal keys of sorted partitions."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa


def valid_rows(column: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
    """Index and float64 vector of each row that is neither null nor empty and holds neither null nor non-finite components."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    off = column.offsets.to_numpy()
    base = column.values
    hole = base.is_null().to_numpy(zero_copy_only=False) if base.null_count else np.zeros(len(base), bool)
    x = base.fill_null(0).cast(pa.float64()).to_numpy(zero_copy_only=False) if len(base) else np.zeros(0)
    bad = np.concatenate([[0], np.cumsum(hole | ~np.isfinite(x))])
    here = ~column.is_null().to_numpy(zero_copy_only=False) if column.null_count else np.ones(len(column), bool)
    for i in np.flatnonzero(here & (off[1:] > off[:-1]) & (bad[off[1:]] == bad[off[:-1]])).tolist():
        yield i, x[off[i] : off[i + 1]]


def runs(batches: Iterator[pa.RecordBatch], keys: list[str], work: Callable[[pa.Table], Iterator[pa.RecordBatch]], most: int = 1 << 14) -> Iterator[pa.RecordBatch]:
    """Call work on tables that hold whole runs of equal keys (rows come sorted by them), about ``most`` rows together."""
    held: list[pa.RecordBatch] = []
    rows = 0
    for b in batches:
        if not b.num_rows:
            continue
        held.append(b)
        rows += b.num_rows
        if rows < most:
            continue
        t = pa.Table.from_batches(held)
        last = np.ones(t.num_rows, bool)
        for k in keys:
            col = t[k].to_numpy()
            last &= col == col[-1]
        cut = int(np.flatnonzero(~last)[-1]) + 1 if (~last).any() else 0
        if cut:
            yield from work(t.slice(0, cut))
            held = t.slice(cut).combine_chunks().to_batches()
            rows = t.num_rows - cut
    if held:
        yield from work(pa.Table.from_batches(held))


def bounds(table: pa.Table, keys: list[str]) -> np.ndarray:
    """Where runs of equal keys begin, with the end."""
    new = np.zeros(table.num_rows, bool)
    new[:1] = True
    for k in keys:
        col = table[k].to_numpy()
        new[1:] |= col[1:] != col[:-1]
    return np.append(np.flatnonzero(new), table.num_rows)


def matrix(column: pa.ChunkedArray | pa.Array, dtype: str) -> np.ndarray:
    """Rows of equally long binary cells."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not len(column):
        return np.zeros((0, 0), dtype)
    return np.frombuffer(b"".join(column.to_pylist()), dtype).reshape(len(column), -1)
