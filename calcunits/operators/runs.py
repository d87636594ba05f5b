"""Runs of equal keys in a sorted stream of Arrow batches, in bounded memory."""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


def changes(table: pa.Table | pa.RecordBatch, cols: Sequence[str]) -> np.ndarray:
    """True at each row that differs from the one before in some of ``cols``; nulls are equal."""
    n = table.num_rows
    out = np.zeros(n, bool)
    if n:
        out[0] = True
    for c in cols:
        col = table.column(c)
        col = col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col
        if n > 1:
            a, b = col.slice(0, n - 1), col.slice(1)
            same = pc.fill_null(pc.equal(a, b), False).to_numpy(zero_copy_only=False)
            both = pc.and_(pc.is_null(a), pc.is_null(b)).to_numpy(zero_copy_only=False)
            out[1:] |= ~(same | both)
    return out


def runs(batches: Iterable[pa.RecordBatch], cols: Sequence[str], chunk_on: Sequence[str] = (), max_rows: int | None = None) -> Iterator[tuple[tuple, pa.Table]]:
    """(key, rows) of each run of equal ``cols``. With ``max_rows`` a longer run comes in pieces, each whole in ``chunk_on``."""
    held: list[pa.RecordBatch] = []
    key: tuple | None = None

    def flush(last: bool) -> Iterator[tuple[tuple, pa.Table]]:
        nonlocal held
        if not held:
            return
        rows = pa.Table.from_batches(held)
        if max_rows is None or not chunk_on:
            if last:
                held = []
                yield key, rows
            return
        edges = [*np.flatnonzero(changes(rows, chunk_on)), rows.num_rows]
        start = 0
        for i in range(1, len(edges)):
            at_end = i == len(edges) - 1
            if at_end and not last:  # the last key may go on in the next batch
                break
            if edges[i] - start >= max_rows or at_end:
                yield key, rows.slice(start, edges[i] - start)
                start = int(edges[i])
        held = rows.slice(start).to_batches() if start < rows.num_rows else []

    for batch in batches:
        edges = [*np.flatnonzero(changes(batch, cols)), batch.num_rows]
        for a, b in zip(edges, edges[1:], strict=False):
            name = tuple(batch.column(c)[int(a)].as_py() for c in cols)
            if name != key:
                yield from flush(True)
                key = name
            held.append(batch.slice(int(a), int(b - a)))
            if max_rows is not None and sum(x.num_rows for x in held) > max_rows:
                yield from flush(False)
    yield from flush(True)
