"""Lower bounds between query boxes and the boxes of stored sequences.

Sequences come as packed rows (`packed`) and are judged where they lie. Queries up to a counted limit travel inside the
kernel and meet all sequences of a batch at once; beyond it, candidate pairs are joined with both sides' packed rows, so
that nothing is fetched to the driver. Where the query is longer than the sequence the roles are swapped, as only the
shorter side may be slid. With slide='query' the query's boxes are slid all the same, as the plain definition over the
points of a sequence does: all values and runs then lie on the sequence, but on one shorter than the query the second
bound may pass the distance, and there is none (infinity) where no box of the query fits.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import batch as B
from ..functions import kernels as K
from ..functions.batch import Boxes, Query
from . import packed as P
from .distance import merge_intervals

#: Query boxes that travel inside the kernel.
QUERY_BOXES = 50_000
_ROW = ("begin", "own_lo", "own_hi", "n", "lo", "hi")
_KINDS = {"string": pa.string(), "long": pa.int64(), "double": pa.float64()}


def held_queries(query_boxes: DataFrame, limit: int = QUERY_BOXES) -> list[tuple[str, Query]] | None:
    """The queries with their boxes, in order of ids; None if they have more than `limit` boxes."""
    rows = query_boxes.select("seq_id", "start", "n", "lo", "hi").limit(limit + 1).toArrow()
    if rows.num_rows > limit:
        return None
    rows = rows.combine_chunks().sort_by([("seq_id", "ascending"), ("start", "ascending")])
    out: dict[str, list] = {}
    for q, n, lo, hi in zip(rows["seq_id"].to_pylist(), rows["n"].to_pylist(), rows["lo"].to_pylist(), rows["hi"].to_pylist(), strict=True):
        out.setdefault(q, []).append((n, lo, hi))
    return [(q, Query(np.array([b[0] for b in x], np.int64), np.array([b[1] for b in x]), np.array([b[2] for b in x]))) for q, x in out.items()]


def packed_boxes(boxes: DataFrame, reach: int) -> DataFrame:
    return boxes if P.is_packed(boxes) else P.pack_boxes(boxes, reach)


def longest(queries: list[tuple[str, Query]] | None, query_boxes: DataFrame | list) -> int:
    """Points of the longest query."""
    if queries is not None:
        return max((q.points for _, q in queries), default=1)
    return query_boxes.groupBy("seq_id").agg(F.sum("n").alias("n")).agg(F.max("n")).first()[0] or 1


def over(boxes: DataFrame, query_boxes: DataFrame | list[tuple[str, Query]], kernel: Callable, schema: str, candidates: DataFrame | None = None, limit: int = QUERY_BOXES) -> DataFrame:
    """kernel(sequences, query, numbers of sequences) -> (numbers, further columns): rows (query_id, seq_id, ...) for all
    pairs, or the candidate pairs (query_id, seq_id). A long sequence gives rows for each of its chunks."""
    held = query_boxes if isinstance(query_boxes, list) else held_queries(query_boxes, limit)
    rows = packed_boxes(boxes, P.REACH if P.is_packed(boxes) else max(longest(held, query_boxes), 1))
    schema = f"query_id string, seq_id string, {schema}"
    names, kinds = [c.split()[0] for c in schema.split(", ")], [_KINDS[c.split()[1]] for c in schema.split(", ")]

    chosen = candidates is not None

    def told(query_ids, seq_ids, columns) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(x, k) if not isinstance(x, pa.Array) else x for x, k in zip((query_ids, seq_ids, *columns), kinds, strict=True)], names=names)

    def together(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            b = P.read_boxes(batch.select(list(_ROW)))
            wanted = None
            if chosen:
                flat, at = P.lists(batch.column("wanted"))
                wanted = flat, np.repeat(np.arange(b.size), np.diff(at))
            for q, query in held:
                which = np.arange(b.size) if wanted is None else np.unique(wanted[1][wanted[0] == q])
                if len(which):
                    found, *columns = kernel(b, query, which)
                    if len(found):
                        yield told(pa.array([q] * len(found)), batch.column("seq_id").take(pa.array(found)), columns)

    def by_query(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:  # in the order of queries: each meets all its sequences of the batch at once
            for lo, hi in P.stretches(batch.column("query_id")):
                part = batch.slice(lo, hi - lo)
                query = next(P.read_queries(part.slice(0, 1).select([f"q_{c}" for c in _ROW])))
                found, *columns = kernel(P.read_boxes(part.select(list(_ROW))), query, np.arange(hi - lo))
                if len(found):
                    at = pa.array(np.asarray(found, np.int64))
                    yield told(part.column("query_id").take(at), part.column("seq_id").take(at), columns)

    if held is not None:
        if candidates is not None:
            rows = rows.join(candidates.groupBy("seq_id").agg(F.collect_set("query_id").alias("wanted")), "seq_id")
        return rows.mapInArrow(together, schema)
    q = P.pack_boxes(query_boxes.withColumnRenamed("query_id", "seq_id"), 1, 1 << 40).select(F.col("seq_id").alias("query_id"), *[F.col(c).alias(f"q_{c}") for c in _ROW])
    if candidates is None:  # all pairs are asked for
        candidates = q.select("query_id").join(rows.select("seq_id").distinct(), F.lit(True))
    pairs = candidates.select("query_id", "seq_id").distinct().join(rows, "seq_id").join(q.hint("merge"), "query_id")
    return pairs.select("query_id", "seq_id", *_ROW, *[f"q_{c}" for c in _ROW]).mapInArrow(by_query, schema)


def pair_norm(b: Boxes, q: Query, s: int, mode: str = "definition") -> float:
    """Second bound of a query that is longer than the sequence, or by greedy growth: one pair at a time."""
    own = b.query(s)
    short, long = (own, q) if q.points > own.points else (q, own)
    gap = K.gaps(long.lo[None], long.hi[None], short.lo[:, None], short.hi[:, None])
    if mode == "greedy":
        return min(float(K.box_norms_greedy(long.n, g, n)[0].min()) for g, n in zip(gap, short.n.tolist(), strict=True))
    return float(K.least_norms(long.n, gap, short.n).min())


def norms(b: Boxes, q: Query, which: np.ndarray, swap: bool = True, mode: str = "definition", slide: str = "shorter") -> np.ndarray:
    """Second bound of each of the given sequences."""
    out = np.full(len(which), np.inf)
    swapped = (b.total[which] < q.points) & (slide == "shorter")
    if mode == "definition" and not swapped.all():
        out[~swapped] = B.least_norms(b, q, which[~swapped])
    for i in np.flatnonzero(swapped if mode == "definition" else np.ones(len(which), bool)).tolist():
        if swap or not swapped[i]:
            out[i] = pair_norm(b, q, int(which[i]), mode)
    return out


def sequence_bounds(boxes: DataFrame, query_boxes: DataFrame, candidates: DataFrame | None = None, swap: bool = True, mode: str = "definition", eps: float | None = None, limit: int = QUERY_BOXES, slide: str = "shorter") -> DataFrame:
    """(query_id, seq_id, qlen, slen, bound_gap, bound_norm): both lower bounds of the distance.

    With eps only pairs whose second bound is within it come out, and the second bound is taken where the first one is.
    Without swap, a sequence shorter than the query has no bound (infinity).
    """

    def kernel(b: Boxes, q: Query, which: np.ndarray):
        if len(which) < b.size:
            b, back = b.take(which), which
            which = np.arange(b.size)
        else:
            back = which
        gap = B.least_gaps(b, q)
        if eps is not None:
            which = which[gap <= eps]
        norm = norms(b, q, which, swap, mode, slide)
        if eps is not None:
            which, norm = which[norm <= eps], norm[norm <= eps]
        own = np.array([b.n[x:y].sum() for x, y in zip(b.own[0][which].tolist(), b.own[1][which].tolist(), strict=True)], np.int64)
        return back[which], np.full(len(which), q.points), own, gap[which], norm

    rows = over(boxes, query_boxes, kernel, "qlen long, slen long, bound_gap double, bound_norm double", candidates, limit)
    return rows.groupBy("query_id", "seq_id", "qlen").agg(F.sum("slen").alias("slen"), F.min("bound_gap").alias("bound_gap"), F.min("bound_norm").alias("bound_norm"))


def kept(boxes: DataFrame, query_boxes: DataFrame | list[tuple[str, Query]], eps: float, candidates: DataFrame | None = None, listed: bool = False) -> DataFrame:
    """(query_id, seq_id) of the pairs that both bounds keep, of sequences no shorter than the query.

    listed: the same pairs as (seq_id, wanted), a row per row of packed boxes with all its queries, where the queries
    travel in the kernel: nothing is moved.
    """
    if listed and isinstance(query_boxes, list) and candidates is None:
        return _kept_rows(boxes, query_boxes, eps)

    def kernel(b: Boxes, q: Query, which: np.ndarray):
        hit = which[B.kept(b.take(which) if len(which) < b.size else b, q, eps)]
        return hit, b.total[hit]

    return over(boxes, query_boxes, kernel, "slen long", candidates).select("query_id", "seq_id").distinct()


def _kept_rows(rows: DataFrame, queries: list[tuple[str, Query]], eps: float) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = pa.array([name for name, _ in queries], pa.string())
        for batch in batches:
            if not batch.num_rows or not queries:
                continue
            b = P.read_boxes(batch.select(list(_ROW)))
            hit = B.kept_by_all(b, [query for _, query in queries], eps)
            some = np.flatnonzero(hit.any(1))
            at = np.concatenate(([0], np.cumsum(hit[some].sum(1))))
            wanted = pa.ListArray.from_arrays(pa.array(at, pa.int32()), names.take(pa.array(np.nonzero(hit[some])[1])))
            yield pa.RecordBatch.from_arrays([batch.column("seq_id").take(pa.array(some)), wanted], names=["seq_id", "wanted"])

    return rows.select("seq_id", *_ROW).mapInArrow(run, "seq_id string, wanted array<string>")


def anchors(boxes: DataFrame, query_boxes: DataFrame, mode: str = "definition", candidates: DataFrame | None = None, eps: float | None = None) -> DataFrame:
    """(query_id, qbox, seq_id, side, mbr, gap, dnorm, start, end): every anchor's value and the points that take part.

    mbr counts the boxes of the longer side from 1 (in each chunk of a long sequence); with eps only anchors within it
    come out.
    """

    def kernel(b: Boxes, q: Query, which: np.ndarray):
        rows: list[tuple] = []
        for s in which.tolist():
            seq = b.query(s)
            swapped = q.points > seq.points
            short, long = (seq, q) if swapped else (q, seq)
            lo, hi = (0, len(q.n)) if swapped else (int(b.own[0][s] - b.first[s]), int(b.own[1][s] - b.first[s]))
            begin = 0 if swapped else int(b.begin[s])
            for i, (n, low, high) in enumerate(zip(short.n.tolist(), short.lo, short.hi, strict=True)):
                gap = K.gaps(long.lo, long.hi, low, high)
                value, start, end = (K.box_norms_greedy if mode == "greedy" else K.box_norms)(long.n, gap, n)
                pick = np.flatnonzero(np.isfinite(value) if eps is None else value <= eps)
                rows += [(s, i + 1, "query" if swapped else "data", j - lo + 1, float(gap[j]), float(value[j]), begin + int(start[j]), begin + int(end[j])) for j in pick.tolist() if lo <= j < hi]
        return tuple(zip(*rows, strict=True)) if rows else ([],) * 8

    names = "query_id", "qbox", "seq_id", "side", "mbr", "gap", "dnorm", "start", "end"
    return over(boxes, query_boxes, kernel, "qbox long, side string, mbr long, gap double, dnorm double, start long, end long", candidates).select(*names)


def intervals(boxes: DataFrame, query_boxes: DataFrame, eps_list: list[float], candidates: DataFrame | None = None, involve: str = "argmin", chunked: bool = True, slide: str = "shorter") -> DataFrame:
    """(query_id, seq_id, eps, side, start, end): merged runs of the points that take part in a value within eps.

    involve: 'argmin' the cheapest stretch of each anchor; 'ties' all its equally cheap stretches; 'within' every aligned
    stretch within eps (both take in more points). Where roles are swapped the runs lie on the query, and the whole
    sequence answers; with slide='query' none are. chunked: whether a sequence may have several rows, whose runs are then
    joined.
    """
    most = max(eps_list)

    def one(b: Boxes, q: Query, s: int) -> tuple[list[tuple[float, int, int]], str]:
        """Spans of one pair, where the roles are swapped or more than the cheapest stretches count."""
        seq = b.query(s)
        swapped = slide == "shorter" and q.points > seq.points
        short, long = (seq, q) if swapped else (q, seq)
        begin = 0 if swapped else int(b.begin[s])
        lo, hi = (0, len(long.n)) if swapped else (int(b.own[0][s] - b.first[s]), int(b.own[1][s] - b.first[s]))
        spans: list[tuple[float, int, int]] = []
        every = K.gaps(long.lo[None], long.hi[None], short.lo[:, None], short.hi[:, None])
        near = K.least_norms(long.n, every, short.n) <= most + 1e-9
        for n, gap in zip(short.n[near].tolist(), every[near], strict=True):
            value, start, end = K.box_norms(long.n, gap, n)
            spans += zip(value[lo:hi].tolist(), (begin + start[lo:hi]).tolist(), (begin + end[lo:hi]).tolist(), strict=True)
            if involve != "argmin":
                x, mean = K.aligned_windows(long.n, gap, n)
                c = np.concatenate(([0], np.cumsum(long.n)))
                for at, m in zip(x.tolist(), mean.tolist(), strict=True):
                    inside = value[(c[:-1] >= at) & (c[1:] <= at + n) & (long.n < n)]
                    if involve == "within" or len(inside) and m <= inside.max() + 1e-12 and np.any(np.abs(inside - m) <= 1e-12):
                        spans.append((m, begin + at + 1, begin + at + n))
        return spans, "query" if swapped else "data"

    def kernel(b: Boxes, q: Query, which: np.ndarray):
        if len(which) < b.size:
            b, back = b.take(which), which
        else:
            back = which
        near = np.flatnonzero(B.least_gaps(b, q) <= most + 1e-9)
        alone = (b.total[near] < q.points) & (slide == "shorter") | (involve != "argmin")
        seq, value, start, end = B.anchored_spans(b, q, near[~alone], most)
        out = []
        single = [(s, *one(b, q, s)) for s in near[alone].tolist()]
        for eps in eps_list:
            key, a, z = B.merged(seq[value <= eps], start[value <= eps], end[value <= eps])
            rows = [(key, "data", a, z)]
            for s, spans, side in single:
                runs = K.merged([(a, z) for v, a, z in spans if v <= eps])
                rows.append((np.full(len(runs), s), side, np.array([a for a, _ in runs], np.int64), np.array([z for _, z in runs], np.int64)))
                if side == "query" and runs:
                    rows.append((np.array([s]), "data", np.array([1]), b.total[[s]]))
            out += [(back[k], np.full(len(k), eps), np.full(len(k), side, object), a, z) for k, side, a, z in rows if len(k)]
        return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else ([],) * 5

    rows = over(boxes, query_boxes, kernel, "eps double, side string, start long, end long", candidates)
    return merge_intervals(rows, ["query_id", "seq_id", "eps", "side"]) if chunked else rows
