"""Whole sequences out of sorted Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame


def by_sequence(rows: DataFrame, keys: list[str], order: list[str]) -> DataFrame:
    """One exchange by the keys; inside each partition the sequences lie one behind the other, in order."""
    return rows.repartition(*keys).sortWithinPartitions(*keys, *order)


#: Rows of a side that may be broadcast.
BROADCAST_ROWS = 200_000


def small(df: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """Marks a side for broadcasting if it is counted within the limit; else the plan decides."""
    from pyspark.sql import functions as F

    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df


def vectors(column) -> np.ndarray:
    """list<double> of one size as a matrix."""
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1)


def whole(batches: Iterator[pa.RecordBatch], n_keys: int, least_rows: int = 20_000) -> Iterator[pa.RecordBatch]:
    """Regroups batches so that no sequence (equal values in the first n_keys columns) is cut between two of them."""
    held: list[pa.RecordBatch] = []
    rows = 0

    def joined() -> pa.RecordBatch:
        return pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        rows += batch.num_rows
        if rows < least_rows:
            continue
        table = joined()
        cut = int(edges(table, n_keys)[-2])
        if cut:
            yield table.slice(0, cut)
        held, rows = [table.slice(cut)], table.num_rows - cut
    if held:
        yield joined()


def edges(batch: pa.RecordBatch, n_keys: int) -> np.ndarray:
    """Where each sequence starts, and the end."""
    import pyarrow.compute as pc

    n = batch.num_rows
    new = np.zeros(n, bool)
    new[:1] = True
    for k in range(n_keys):
        c = batch.column(k)
        new[1:] |= pc.not_equal(c.slice(1), c.slice(0, n - 1)).to_numpy(zero_copy_only=False).astype(bool)
    return np.concatenate((np.flatnonzero(new), [n]))


def lists(x: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * x.shape[1], pa.int32()), pa.array(np.ascontiguousarray(x).ravel()))
