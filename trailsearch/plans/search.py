"""Range search by filter and refine, nearest sequences, similar pairs, and the baselines."""

from __future__ import annotations

import math
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import batch as B
from ..functions import means as M
from ..functions.features import window_trail
from ..operators import bounds, cut, distance, packed
from ..operators.rows import edges, small, whole
from . import index as ix


def phase_gap(index: DataFrame, query_boxes: DataFrame, eps: float, dims: int) -> DataFrame:
    """First pruning: (query_id, seq_id, bound_gap) of sequences with a box within eps of a query box."""
    return ix.lookup(index, query_boxes, eps, dims).groupBy("query_id", "seq_id").agg(F.min("gap").alias("bound_gap"))


def phase_norm(boxes: DataFrame, query_boxes: DataFrame, candidates: DataFrame, eps: float, swap: bool = True, mode: str = "definition") -> DataFrame:
    """Second pruning of the candidates by the count-weighted bound."""
    return bounds.sequence_bounds(boxes, query_boxes, candidates, swap, mode, eps)


def range_search(points: DataFrame | None, index: DataFrame, queries: DataFrame, eps: float, dims: int = 3, verify: bool = False, pad: float = cut.PAD, max_points: int = cut.MAX_POINTS) -> DataFrame:
    """All phases: (query_id, seq_id, bound_gap, bound_norm [, dist]). A superset of the answers, or with verify these.

    index: flat boxes (`index.build` or `index.flat`). Only boxes of candidates are fetched for the second bound, and only
    points of its survivors for the exact distance. Over a packed index, `search` does it in one pass.
    """
    query_boxes = cut.cut(queries, pad, max_points)
    first = phase_gap(index, query_boxes, eps, dims)
    out = phase_norm(ix.unflat(index, dims), query_boxes, first, eps).select("query_id", "seq_id", "bound_gap", "bound_norm")
    if verify:
        exact = distance.sequence_distance(points, queries, eps, out.select("query_id", "seq_id"))
        out = out.join(exact.select("query_id", "seq_id", "dist"), ["query_id", "seq_id"])
    return out


def solution_intervals(index: DataFrame, queries: DataFrame, eps: float, dims: int = 3, involve: str = "argmin", pad: float = cut.PAD, max_points: int = cut.MAX_POINTS, slide: str = "shorter") -> DataFrame:
    """The estimated stretches of all answers, from flat boxes; slide: as in `bounds`."""
    query_boxes = cut.cut(queries, pad, max_points)
    return bounds.intervals(ix.unflat(index, dims), query_boxes, [eps], phase_gap(index, query_boxes, eps, dims), involve, slide=slide)


# ---- over a packed index: cutting the queries, both prunings and the intervals in one pass without an exchange


def _near(index: ix.Packed, held: list[tuple[str, B.Query]], eps: float) -> DataFrame:
    """The rows whose sequences lie within eps of some query: literal ranges that reach the Parquet scan."""
    index.holds(max((q.points for _, q in held), default=1))
    if not 0 < len(held) <= ix.LITERAL_BOXES:
        return index.rows
    one = lambda q: reduce(Column.__and__, [(F.col(f"lo_{d}") <= float(q.hi[:, d].max()) + eps) & (F.col(f"hi_{d}") >= float(q.lo[:, d].min()) - eps) for d in range(index.dims)])
    return index.rows.where(reduce(Column.__or__, [one(q) for _, q in held]))


def search(index: ix.Packed, queries: DataFrame, eps: float, points: DataFrame | None = None, pad: float = cut.PAD, max_points: int = cut.MAX_POINTS, slide: str = "shorter") -> DataFrame:
    """(query_id, seq_id, qlen, slen, bound_gap, bound_norm, si [, dist]): both prunings and the estimated stretches.

    si: array of (start, end) on the sequence; where the query is longer, `si_query` holds those on the query and si the
    whole sequence (slide: as in `bounds`). With points (packed or not) only true answers, with their distances. Queries of over
    `bounds.QUERY_BOXES` boxes are joined by candidate pairs instead of travelling in the kernel.
    """
    held = cut.held(queries, pad, max_points)
    if held is None:
        asked = cut.cut(queries, pad, max_points)
        first = ix.grid_candidates(index, asked, eps)
        both, spans = bounds.sequence_bounds(index.rows, asked, first, eps=eps, slide=slide), bounds.intervals(index.rows, asked, [eps], first, chunked=index.chunked, slide=slide)
    else:
        rows = _near(index, held, eps)
        both, spans = bounds.sequence_bounds(rows, held, eps=eps, slide=slide), bounds.intervals(rows, held, [eps], chunked=index.chunked, slide=slide)
    run = lambda side: F.array_sort(F.collect_list(F.when(F.col("side") == side, F.struct("start", "end"))))
    out = both.join(spans.groupBy("query_id", "seq_id").agg(run("data").alias("si"), run("query").alias("si_query")), ["query_id", "seq_id"])
    if points is not None:
        exact = distance.sequence_distance(points, queries, eps, out.select("query_id", "seq_id"))
        out = out.join(exact.select("query_id", "seq_id", "dist"), ["query_id", "seq_id"])
    return out


def intervals(index: ix.Packed, queries: DataFrame, eps: float, involve: str = "argmin", pad: float = cut.PAD, max_points: int = cut.MAX_POINTS) -> DataFrame:
    """(query_id, seq_id, eps, side, start, end): the three phases down to the estimated stretches, in one pass."""
    held = cut.held(queries, pad, max_points)
    if held is None:
        asked = cut.cut(queries, pad, max_points)
        return bounds.intervals(index.rows, asked, [eps], ix.grid_candidates(index, asked, eps), involve, index.chunked)
    return bounds.intervals(_near(index, held, eps), held, [eps], None, involve, index.chunked)


def top_k(points: DataFrame, boxes: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, rank, seq_id, dist): the k nearest sequences, exact.

    A first pass hands on, per task, the k least bounds of each query; the exact distances of the k least overall give a
    radius per query that holds at least k sequences. A second pass hands on the sequences whose bound is within the
    radius; only those are measured. Bounds of all pairs are never moved.
    """
    held = cut.held(queries)
    asked = cut.cut(queries) if held is None else held
    most = bounds.longest(held, asked)
    packed = bounds.packed_boxes(boxes, most)

    def least(b: B.Boxes, q: B.Query, which: np.ndarray):
        norm = bounds.norms(b, q, which)
        first = np.argsort(norm, kind="stable")[:k]
        return which[first], norm[first]

    by = Window.partitionBy("query_id").orderBy("bound_norm", "seq_id")
    few = bounds.over(packed, asked, least, "bound_norm double").groupBy("query_id", "seq_id").agg(F.min("bound_norm").alias("bound_norm"))
    seeds = few.withColumn("r", F.row_number().over(by)).where(F.col("r") <= k).select("query_id", "seq_id")
    radius = distance.sequence_distance(points, queries, None, seeds).groupBy("query_id").agg(F.max("dist").alias("radius"))
    if held is None:
        close = bounds.sequence_bounds(packed, asked).join(radius, "query_id").where(F.col("bound_norm") <= F.col("radius") + 1e-9)
    else:
        reach = {r["query_id"]: r["radius"] for r in radius.collect()}  # a row per query, and the queries are held
        close = bounds.over(packed, [(n, B.Query(q.n, q.lo, q.hi, reach.get(n, -1.0))) for n, q in held], _within, "bound_norm double")
    exact = distance.sequence_distance(points, queries, None, close.select("query_id", "seq_id").distinct())
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("dist", "seq_id"))
    return exact.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "seq_id", "dist")


def _within(b: B.Boxes, q: B.Query, which: np.ndarray):
    """Sequences whose bound is within the query's own radius."""
    which = which[B.least_gaps(b, q)[which] <= q.radius + 1e-9]
    norm = bounds.norms(b, q, which)
    return which[norm <= q.radius + 1e-9], norm[norm <= q.radius + 1e-9]


#: Points in a block of a self join.
BLOCK_POINTS = 400_000


@dataclass(frozen=True)
class _Block:
    """Sequences of a block, in order of their sizes and ids."""

    ids: list[str]
    sums: M.Sums
    boxes: B.Boxes


def self_join(points: DataFrame, boxes: DataFrame, eps: float, dims: int = 3, block: int = BLOCK_POINTS) -> DataFrame:
    """(seq_a, seq_b, dist) of all pairs of different sequences within eps, a < b: the collection searched by itself.

    The sequences are dealt to blocks of about `block` points (smaller ones where there are fewer pairs of blocks than the
    cores can take); a block travels as one value, and each two blocks meet in one task, which reads both where they lie:
    nothing is copied for each of its partners. There the shorter sequence of a pair plays the query: stretches by the
    means of their parts, both bounds, then the exact distance of the survivors. Pairs are never moved, and nothing is
    fetched to the driver but the number of points.
    """
    size = points.groupBy("seq_id").count().agg(F.max("count"), F.sum("count")).first()
    longest, total = size[0] or 1, size[1] or 0
    cores = points.sparkSession.sparkContext.defaultParallelism
    blocks = max(1, -(-total // block), min(-(-total // 2_000), math.isqrt(4 * cores)))
    rows = packed.pack_points(points, longest).select("seq_id", "points", "vecs")  # a row per sequence, as are the boxes
    rows = rows.join(bounds.packed_boxes(boxes, longest).select("seq_id", "begin", "own_lo", "own_hi", "n", "lo", "hi").hint("merge"), "seq_id")
    rows = rows.withColumn("block", F.pmod(F.xxhash64("seq_id"), F.lit(blocks)).cast("int"))
    names = ["block", "seq_id", "points", "vecs", "begin", "own_lo", "own_hi", "n", "lo", "hi"]

    def closed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in whole(batches, 1, 1):
            ends = edges(batch, 1)
            for lo, hi in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True):
                group, sink = batch.slice(lo, hi - lo), pa.BufferOutputStream()
                group = pa.RecordBatch.from_arrays([group.column(c) for c in names[1:]], names=names[1:])
                with pa.ipc.new_stream(sink, group.schema) as out:
                    out.write_batch(group)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, 1), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["block", "held"])

    def opened(value: pa.BinaryScalar) -> _Block:
        rows = next(iter(pa.ipc.open_stream(value.as_buffer())))
        n = rows.column("points").to_numpy()
        return _Block(rows.column("seq_id").to_pylist(), M.sums(packed.lists(rows.column("vecs"))[0].reshape(int(n.sum()), -1), n), packed.read_boxes(rows.select(names[4:])))

    def met(asking: _Block, asked: _Block) -> Iterator[pa.RecordBatch]:
        """Each sequence of one side as a query to those of the other that are longer, or as long with a larger id."""
        q, s, kept, rows = asking.sums, asked.sums, np.zeros(len(asked.ids), bool), []
        for k in np.unique(q.size).tolist():
            low, high = (int(np.searchsorted(s.size, k, side)) for side in ("left", "right"))
            if low == len(s.size):
                break
            base = int(s.first[low])
            half = M.halves(s, k, base)
            for i in range(int(np.searchsorted(q.size, k)), int(np.searchsorted(q.size, k, "right"))):
                name = asking.ids[i]
                near = M.near_sequences(q, i, s, bisect_right(asked.ids, name, low, high), eps)
                seq, at = M.near_places(q, i, s, near, eps, half, base) if len(near) else (near, near)
                if not len(seq):
                    continue
                near = seq[np.concatenate(([True], seq[1:] != seq[:-1]))]
                kept[near[B.kept(asked.boxes.take(near), asking.boxes.query(i), eps + 1e-9)]] = True  # the exact distance decides
                left = np.flatnonzero(kept[seq])
                kept[near] = False
                seq, (hit, mean) = seq[left], M.least_means(q, i, s, at[left], eps)
                if not len(hit):
                    continue
                seq = seq[hit]
                new = np.flatnonzero(np.concatenate(([True], seq[1:] != seq[:-1])))
                found = [asked.ids[j] for j in seq[new].tolist()]
                rows += [(name, x, d) if name < x else (x, name, d) for x, d in zip(found, np.minimum.reduceat(mean, new).tolist(), strict=True)]
            if len(rows) > 50_000:
                yield told(rows)
                rows = []
        if rows:
            yield told(rows)

    def told(rows: list[tuple[str, str, float]]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.string(), pa.string(), pa.float64()), strict=True)], names=["seq_a", "seq_b", "dist"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for one, two, a, b in zip(batch.column("block").to_pylist(), batch.column("other").to_pylist(), batch.column("held"), batch.column("held_other"), strict=True):
                first = opened(a)
                if one == two:
                    yield from met(first, first)
                else:
                    second = opened(b)
                    yield from met(first, second)
                    yield from met(second, first)

    dealt = rows.select(*names).repartitionById(blocks, "block").sortWithinPartitions("block", "points", "seq_id")
    held = dealt.mapInArrow(closed, "block int, held binary").repartitionById(blocks, "block")
    other = held.select(F.col("block").alias("other"), F.col("held").alias("held_other"))
    return held.join(other.hint("shuffle_replicate_nl"), F.col("block") <= F.col("other")).mapInArrow(run, "seq_a string, seq_b string, dist double")


# ---- baselines


def scan_answers(points: DataFrame, queries: DataFrame, eps: float) -> DataFrame:
    """Sequential scan: the exact distance to every sequence."""
    return distance.sequence_distance(points, queries).where(F.col("dist") <= eps)


def sum_pairs(a: DataFrame, b: DataFrame) -> DataFrame:
    """(seq_a, seq_b, total): the sum over all pairs of points, which grows with the number of points.

    Shown only to be rejected; by partial sums, so pairs of points are not kept.
    """
    from ..functions.columns import point_distance

    left = a.select(F.col("seq_id").alias("seq_a"), F.col("vec").alias("va"))
    right = small(b.select(F.col("seq_id").alias("seq_b"), F.col("vec").alias("vb")))
    return left.join(right, F.lit(True)).groupBy("seq_a", "seq_b").agg(F.sum(point_distance(F.col("va"), F.col("vb"))).alias("total"))


def key_frames(points: DataFrame, boxes: DataFrame, pick: str = "first") -> DataFrame:
    """One point per box as its key: the first, the middle, or the one nearest to the box's centre."""
    from ..functions.columns import point_distance

    inside = points.join(boxes, (points["seq_id"] == boxes["seq_id"]) & points["pos"].between(boxes["start"], boxes["start"] + boxes["n"] - 1)).drop(boxes["seq_id"])
    centre = F.zip_with("lo", "hi", lambda a, b: (a + b) / 2)
    rank = {"first": F.col("pos").cast("double"), "middle": F.abs(F.col("pos") - F.col("start") - F.floor((F.col("n") - 1) / 2)).cast("double"), "medoid": F.round(point_distance(F.col("vec"), centre), 9)}[pick]
    least = F.min(F.struct(rank.alias("rank"), F.col("pos"), F.col("vec")))
    return inside.groupBy("seq_id", "mbr_no").agg(least.alias("key")).select("seq_id", "mbr_no", F.col("key.pos").alias("pos"), F.col("key.vec").alias("vec"))


def key_frame_search(points: DataFrame, boxes: DataFrame, queries: DataFrame, eps: float, pick: str = "first") -> DataFrame:
    """(query_id, seq_id) whose key frames come within eps of a key frame of the query. May miss answers."""
    from ..functions.columns import point_distance

    keys = key_frames(points, boxes, pick)
    asked = small(key_frames(queries, cut.cut(queries), pick).select(F.col("seq_id").alias("query_id"), F.col("vec").alias("qvec")))
    return keys.join(asked, point_distance(F.col("vec"), F.col("qvec")) <= eps).select("query_id", "seq_id").distinct()


def window_index(series: DataFrame, queries: DataFrame, w: int, eps: float, pad: float = cut.PAD, max_points: int = cut.MAX_POINTS) -> DataFrame:
    """One-dimensional windows: (query_id, seq_id) that a box of the w-dimensional trail keeps, by the query's p pieces.

    A mean of at most eps over k points leaves one of the p = k div w disjoint pieces with a sum of at most k * eps / p,
    and the Euclidean distance is at most the sum: no answer is missed if the query has at least w points.
    """
    from ..functions.columns import box_gap

    boxes = cut.cut(window_trail(series, w), pad, max_points)
    sizes = queries.groupBy("seq_id").agg(F.count("*").alias("k"))
    pieces = window_trail(queries, w).where((F.col("pos") - 1) % w == 0).join(sizes, "seq_id")
    asked = small(pieces.select(F.col("seq_id").alias("query_id"), F.col("vec").alias("q"), (F.col("k") * eps / F.floor(F.col("k") / w)).alias("reach")))
    return boxes.join(asked, box_gap(F.col("lo"), F.col("hi"), F.col("q"), F.col("q")) <= F.col("reach")).select("query_id", "seq_id").distinct()
