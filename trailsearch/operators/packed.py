"""Collections with a row per sequence: what a search reads without moving anything.

A row holds the boxes (or the points) of one sequence in order. A very long sequence has a row per chunk of CHUNK
positions, and each row also holds what lies within `reach` positions of its chunk, so that no stretch of up to that many
points is cut: rows are judged on their own, and a pair's least value over the rows of a sequence is its value.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.batch import Boxes, Query
from ..functions.kernels import greedy_cut
from .cut import CHUNK

#: Points of the longest query that a packed collection answers, if nothing else is asked for.
REACH = 4096


def _chunks(start: Column, end: Column, chunk: int, reach: int) -> Column:
    """Numbers of the chunks that positions start..end belong to: their own first, then those near by."""
    own = F.floor((start - 1) / chunk).cast("long")
    near = F.array(own, F.when((own > 0) & (start - 1 - own * chunk < reach), own - 1), F.when((own + 1) * chunk - end < reach, own + 1))
    return F.filter(near, lambda c: c.isNotNull())


def pack_boxes(boxes: DataFrame, reach: int = REACH, chunk: int = CHUNK) -> DataFrame:
    """(seq_id, chunk, begin, own_lo, own_hi, n, lo, hi): corners of all boxes in a row; own: the boxes that the row answers for."""
    chunk = max(chunk, reach)
    near = boxes.select("seq_id", "start", F.col("n").cast("long").alias("n"), "lo", "hi", F.posexplode(_chunks(F.col("start"), F.col("start") + F.col("n") - 1, chunk, reach)).alias("k", "chunk"))
    rows = near.groupBy("seq_id", "chunk").agg(F.array_sort(F.collect_list(F.struct("start", (F.col("k") == 0).alias("own"), "n", "lo", "hi"))).alias("b")).where(F.exists("b", lambda x: x["own"]))
    flags = F.transform("b", lambda x: x["own"])
    return rows.select(
        "seq_id", "chunk", (F.col("b")[0]["start"] - 1).alias("begin"), (F.array_position(flags, True) - 1).cast("long").alias("own_lo"),
        (F.array_position(flags, True) - 1 + F.size(F.filter(flags, lambda x: x))).cast("long").alias("own_hi"),
        F.transform("b", lambda x: x["n"]).alias("n"), F.flatten(F.transform("b", lambda x: x["lo"])).alias("lo"), F.flatten(F.transform("b", lambda x: x["hi"])).alias("hi"),
    )


def pack_points(points: DataFrame, reach: int = REACH, chunk: int = CHUNK) -> DataFrame:
    """(seq_id, chunk, begin, own, vecs): coordinates in a row; own: positions that the row answers for, the first ones.

    Points near the start of a chunk are also held by the one before: a stretch that begins there may go on.
    """
    chunk = max(chunk, reach)
    own = F.floor((F.col("pos") - 1) / chunk).cast("long")
    both = F.filter(F.array(own, F.when((own > 0) & (F.col("pos") - 1 - own * chunk < reach - 1), own - 1)), lambda c: c.isNotNull())
    rows = points.select("seq_id", "pos", "vec", F.posexplode(both).alias("k", "chunk")).groupBy("seq_id", "chunk").agg(F.array_sort(F.collect_list(F.struct("pos", "k", "vec"))).alias("p"))
    return rows.select("seq_id", "chunk", (F.col("p")[0]["pos"] - 1).alias("begin"), F.size(F.filter("p", lambda x: x["k"] == 0)).cast("long").alias("own"), F.size("p").cast("long").alias("points"), F.flatten(F.transform("p", lambda x: x["vec"])).alias("vecs"))


def cut_rows(points: DataFrame, pad, max_points: int, printed: bool = False, reach: int = REACH, chunk: int = CHUNK) -> DataFrame:
    """What `pack_boxes` makes of the cut sequences, out of rows that hold a whole sequence each, without an exchange."""
    width = max(chunk, reach)

    def rows(start: np.ndarray, n: np.ndarray) -> Iterator[tuple[int, np.ndarray, int, int]]:
        """(chunk, boxes, own_lo, own_hi) of a sequence."""
        own = (start - 1) // width
        if own[-1] == 0:
            yield 0, np.arange(len(n)), 0, len(n)
            return
        begins, finishes = start - 1 - own * width < reach, (own + 1) * width - (start + n - 1) < reach
        for c in range(int(own[-1]) + 1):
            held = np.flatnonzero((own == c) | (own == c + 1) & begins | (own == c - 1) & finishes)
            mine = np.flatnonzero(own[held] == c)
            if len(mine):
                yield c, held, int(mine[0]), int(mine[0]) + len(mine)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            if any(batch.column(k).to_numpy().any() for k in (1, 2)):
                raise ValueError("each row must hold a whole sequence")
            size = batch.column(3).to_numpy()
            x = batch.column(4).flatten().to_numpy(zero_copy_only=False).reshape(int(size.sum()), -1)
            pieces = -(-size // chunk)  # each cut on its own
            first = np.cumsum(size) - size
            edge = np.repeat(first, pieces) + chunk * (np.arange(int(pieces.sum())) - np.repeat(np.cumsum(pieces) - pieces, pieces))
            at = np.flatnonzero(greedy_cut(x, np.append(edge, len(x)), pad, max_points, printed))
            n, lo, hi = np.diff(np.append(at, len(x))), np.minimum.reduceat(x, at), np.maximum.reduceat(x, at)
            ends = np.append(np.searchsorted(at, first), len(at))
            out: list[tuple] = []
            for i, (a, z) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)):
                out += [(i, c, int(at[a + held[0]] - first[i]), low, high, a + held) for c, held, low, high in rows(at[a:z] - first[i] + 1, n[a:z])]
            boxes, counts = np.concatenate([r[5] for r in out]), np.array([len(r[5]) for r in out])
            offsets, dims = np.concatenate(([0], np.cumsum(counts))), x.shape[1]
            many = lambda v, d: pa.ListArray.from_arrays(pa.array(offsets * d, pa.int32()), pa.array(np.ascontiguousarray(v[boxes]).ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array([r[0] for r in out])), *[pa.array([r[k] for r in out], pa.int64()) for k in (1, 2, 3, 4)], many(n, 1), many(lo, dims), many(hi, dims)], names=["seq_id", "chunk", "begin", "own_lo", "own_hi", "n", "lo", "hi"])

    return points.where("points > 0").select("seq_id", "chunk", "begin", "points", "vecs").mapInArrow(run, "seq_id string, chunk long, begin long, own_lo long, own_hi long, n array<long>, lo array<double>, hi array<double>")


def is_packed(df: DataFrame) -> bool:
    return "chunk" in df.columns


def stretches(ids) -> Iterator[tuple[int, int]]:
    """Ranges of rows with equal ids, one behind the other."""
    values = ids.to_pylist()
    first = 0
    for i in range(1, len(values) + 1):
        if i == len(values) or values[i] != values[first]:
            yield first, i
            first = i


def lists(column) -> tuple[np.ndarray, np.ndarray]:
    """All values of a list column, and where each row's begin."""
    at = column.offsets.to_numpy()
    return column.flatten().to_numpy(zero_copy_only=False), (at - at[0]).astype(np.int64)


def read_boxes(batch: pa.RecordBatch) -> Boxes:
    """A batch of packed boxes (begin, own_lo, own_hi, n, lo, hi in this order) as arrays."""
    n, first = lists(batch.column(3))
    dims = len(batch.column(4).flatten()) // max(1, len(n))
    lo, hi = (lists(batch.column(k))[0].reshape(-1, dims) if len(n) else np.zeros((0, 1)) for k in (4, 5))
    begin, a, b = (batch.column(k).to_numpy() for k in range(3))
    return Boxes(n, lo, hi, first, begin, np.add.reduceat(n, first[:-1]) if len(n) else n, (first[:-1] + a, first[:-1] + b))


def read_queries(batch: pa.RecordBatch) -> Iterator[Query]:
    b = read_boxes(batch)
    yield from (b.query(i) for i in range(b.size))
