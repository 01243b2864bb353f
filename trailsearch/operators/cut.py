"""Cutting sequences into runs and summing runs up as boxes."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import kernels as K
from ..functions.columns import cost_per_point
from .rows import by_sequence, edges, lists, vectors, whole

PAD, MAX_POINTS = 0.3, 64
#: Longer sequences are cut in pieces of this many points, each on its own: bounds hold for any cut into runs.
CHUNK = 1 << 16
BOXES = "seq_id string, mbr_no long, start long, n long, lo array<double>, hi array<double>"


def cut(points: DataFrame, pad: float | Sequence[float] = PAD, max_points: int = MAX_POINTS, cap_mode: str = "strict", chunk: int = CHUNK) -> DataFrame:
    """Boxes by marginal cost: a point opens a new box if it raised the padded volume per point, or the box is full.

    cap_mode 'printed' lets a box reach max_points + 1. mbr_no counts from 1; a sequence longer than `chunk` goes on with
    the chunk's number in its upper bits. One exchange by (sequence, chunk); sequences of a batch are cut in step.
    Packed points, each row a whole sequence, give packed boxes (see `packed`) where they lie, without an exchange.
    """
    from . import packed

    if packed.is_packed(points):
        return packed.cut_rows(points, pad, max_points, cap_mode == "printed", chunk=chunk)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in whole(batches, 2):
            first, x = edges(batch, 2), vectors(batch.column(3))
            pos = batch.column(2).to_numpy()
            starts = K.greedy_cut(x, first, pad, max_points, cap_mode == "printed")
            at = np.flatnonzero(starts)
            size = np.diff(np.concatenate((at, [len(x)])))
            piece = np.searchsorted(first, at, side="right") - 1
            head = np.searchsorted(at, first[:-1])
            number = np.arange(len(at)) - head[piece] + 1 + (batch.column(1).to_numpy()[at] << 20)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at)), pa.array(number), pa.array(pos[at]), pa.array(size), lists(np.minimum.reduceat(x, at)), lists(np.maximum.reduceat(x, at))], names=["seq_id", "mbr_no", "start", "n", "lo", "hi"])

    rows = points.select("seq_id", F.floor((F.col("pos") - 1) / chunk).cast("long").alias("chunk"), "pos", "vec")
    return by_sequence(rows, ["seq_id", "chunk"], ["pos"]).mapInArrow(run, BOXES)


def held(queries: DataFrame, pad: float | Sequence[float] = PAD, max_points: int = MAX_POINTS, limit: int = 200_000) -> list | None:
    """The boxes of a small query set, cut where it is asked from: (query_id, Query); None beyond `limit` points."""
    from ..functions.batch import Query

    rows = queries.select("seq_id", "pos", "vec").limit(limit + 1).toArrow()
    if rows.num_rows > limit:
        return None
    if not rows.num_rows:
        return []
    batch = rows.combine_chunks().sort_by([("seq_id", "ascending"), ("pos", "ascending")]).to_batches()[0]
    first, x = edges(batch, 1), vectors(batch.column(2))
    at = np.flatnonzero(K.greedy_cut(x, first, pad, max_points))
    size, lo, hi = np.diff(np.append(at, len(x))), np.minimum.reduceat(x, at), np.maximum.reduceat(x, at)
    mine = np.searchsorted(at, first)
    return [(batch.column(0)[int(first[i])].as_py(), Query(size[a:b], lo[a:b], hi[a:b])) for i, (a, b) in enumerate(zip(mine[:-1].tolist(), mine[1:].tolist(), strict=True))]


def cut_packed(packed: DataFrame, dims: int, pad: float = PAD, max_points: int = MAX_POINTS) -> DataFrame:
    """The same cutter as a fold over packed sequences, in the JVM; for sequences of a few hundred points."""
    p = F.col("points")
    vec = lambda x: x["vec"]
    volume = lambda lo, hi: cost_per_point(lo, hi, F.lit(1.0), pad)
    box = lambda start, n, lo, hi: F.struct(start.alias("start"), n.alias("n"), lo.alias("lo"), hi.alias("hi"))
    one = F.lit(1).cast("long")

    def step(state: Column, x: Column) -> Column:
        open_, done = state["open"], state["done"]
        lo = F.zip_with(open_["lo"], vec(x), lambda a, b: F.least(a, b))
        hi = F.zip_with(open_["hi"], vec(x), lambda a, b: F.greatest(a, b))
        new = (volume(lo, hi) / (open_["n"] + 1) > volume(open_["lo"], open_["hi"]) / open_["n"]) | (open_["n"] >= max_points)
        return F.struct(
            F.when(new, box(x["pos"], one, vec(x), vec(x))).otherwise(box(open_["start"], open_["n"] + 1, lo, hi)).alias("open"),
            F.when(new, F.concat(done, F.array(open_))).otherwise(done).alias("done"),
        )

    kind = "array<struct<start:bigint,n:bigint,lo:array<double>,hi:array<double>>>"
    head = F.element_at(p, 1)
    zero = F.struct(box(head["pos"], one, vec(head), vec(head)).alias("open"), F.array().cast(kind).alias("done"))
    boxes = F.aggregate(F.slice(p, F.lit(2), F.size(p)), zero, step, lambda s: F.concat(s["done"], F.array(s["open"])))
    rows = packed.where(F.size("points") > 0).select("seq_id", F.posexplode(boxes).alias("k", "b"))
    return rows.select("seq_id", (F.col("k") + 1).cast("long").alias("mbr_no"), "b.start", "b.n", "b.lo", "b.hi")


def build(points: DataFrame, run: Column, dims: int) -> DataFrame:
    """Boxes of given runs: one aggregation with partial sums."""
    low, high = [F.min(F.col("vec")[d]) for d in range(dims)], [F.max(F.col("vec")[d]) for d in range(dims)]
    return points.groupBy("seq_id", run.cast("long").alias("mbr_no")).agg(F.min("pos").alias("start"), F.count("*").alias("n"), F.array(*low).alias("lo"), F.array(*high).alias("hi"))


def fixed(points: DataFrame, size: int, dims: int) -> DataFrame:
    """Boxes of `size` points each."""
    return build(points, F.floor((F.col("pos") - 1) / size) + 1, dims)


def per_point(points: DataFrame) -> DataFrame:
    """One box per point: the weakest summary, the tightest bounds."""
    return points.select("seq_id", F.col("pos").alias("mbr_no"), F.col("pos").alias("start"), F.lit(1).cast("long").alias("n"), F.col("vec").alias("lo"), F.col("vec").alias("hi"))


def per_sequence(points: DataFrame, dims: int) -> DataFrame:
    return build(points, F.lit(1), dims)


def with_gap_features(points: DataFrame, dims: int) -> DataFrame:
    """Points with their step from the one before, and the time since, as further dimensions."""
    by = Window.partitionBy("seq_id").orderBy("pos")
    steps = [F.coalesce(F.col("vec")[d] - F.lag(F.col("vec")[d]).over(by), F.lit(0.0)) for d in range(dims)]
    return points.withColumn("step", F.array(*steps))
