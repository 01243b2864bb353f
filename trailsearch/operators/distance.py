"""Exact distances between sequences, and the exact solution interval."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import kernels as K
from ..functions.columns import point_distance
from ..functions.scan import Line, least_means, spans
from . import packed as P
from .rows import small

#: Points of queries that travel inside the kernel.
QUERY_POINTS = 200_000


def mean_distance(a: DataFrame, b: DataFrame) -> DataFrame:
    """(seq_a, seq_b, dist, n) of pairs of sequences of equal length, by a join on positions; for smaller collections."""
    pairs = a.select(F.col("seq_id").alias("seq_a"), "pos", F.col("vec").alias("va")).join(b.select(F.col("seq_id").alias("seq_b"), "pos", F.col("vec").alias("vb")), "pos")
    return pairs.groupBy("seq_a", "seq_b").agg(F.avg(point_distance(F.col("va"), F.col("vb"))).alias("dist"), F.count("*").alias("n"))


def sequence_join(points: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, seq_id, offset, mean) of every full overlap, by pairs of points grouped by the difference of positions.

    The declarative form, for both orders of length in one plan; each point meets each query point.
    """
    sizes = lambda df, key, n: df.groupBy(key).agg(F.count("*").alias(n))
    q = queries.withColumnRenamed("seq_id", "query_id").select("query_id", F.col("pos").alias("qpos"), F.col("vec").alias("qvec"))
    pairs = points.join(small(q), F.lit(True))
    each = pairs.groupBy("query_id", "seq_id", (F.col("pos") - F.col("qpos")).alias("shift")).agg(F.avg(point_distance(F.col("vec"), F.col("qvec"))).alias("mean"), F.count("*").alias("n"))
    full = each.join(sizes(q, "query_id", "k"), "query_id").join(sizes(points, "seq_id", "m"), "seq_id").where(F.col("n") == F.least("k", "m"))
    return full.select("query_id", "seq_id", (F.abs("shift") + 1).alias("offset"), "mean")


def held_points(queries: DataFrame, limit: int = QUERY_POINTS) -> list[tuple[str, np.ndarray]] | None:
    """The queries with their points, in order of ids; None if they have more than `limit` points."""
    rows = queries.select("seq_id", "pos", "vec").limit(limit + 1).toArrow()
    if rows.num_rows > limit:
        return None
    out: dict[str, list] = {}
    rows = rows.combine_chunks().sort_by([("seq_id", "ascending"), ("pos", "ascending")])
    for q, v in zip(rows["seq_id"].to_pylist(), rows["vec"].to_pylist(), strict=True):
        out.setdefault(q, []).append(v)
    return [(q, np.array(x, float)) for q, x in out.items()]


def _points(batch: pa.RecordBatch, prefix: str = "") -> list[tuple[np.ndarray, int, int]]:
    """(points, positions before them, positions that the row answers for) of each packed row."""
    begin, own, points = (batch.column(f"{prefix}{c}").to_numpy() for c in ("begin", "own", "points"))
    flat, at = P.lists(batch.column(f"{prefix}vecs"))
    return [(flat[a:z].reshape(n, -1), int(b), int(o)) for a, z, n, b, o in zip(at[:-1].tolist(), at[1:].tolist(), points.tolist(), begin, own, strict=True)]


def over(points: DataFrame, queries: DataFrame | list[tuple[str, np.ndarray]], kernel: Callable, schema: str, candidates: DataFrame | None = None, limit: int = QUERY_POINTS, many: Callable | None = None) -> DataFrame:
    """kernel(query, points, positions before them, positions to answer for) -> rows: (query_id, seq_id, ...) for all pairs
    or the candidate pairs. A long sequence gives rows for each of its chunks; a query longer than a sequence meets it
    whole. Queries up to a counted number of points travel inside the kernel; beyond it pairs are joined. many(seq_ids,
    points, queries, wanted queries) -> batches of columns, if given, takes many sequences at once. Candidates may also come
    as (seq_id, wanted), with all queries of a sequence in a list."""
    held = queries if isinstance(queries, list) else held_points(queries, limit)
    if not P.is_packed(points):
        most = max((len(q) for _, q in held), default=1) if held is not None else queries.groupBy("seq_id").count().agg(F.max("count")).first()[0]
        points = P.pack_points(points, max(most, 1))
    schema = f"query_id string, seq_id string, {schema}"
    names, kinds = [c.split()[0] for c in schema.split(", ")], [{"string": pa.string(), "long": pa.int64(), "double": pa.float64()}[c.split()[1]] for c in schema.split(", ")]

    chosen = candidates is not None

    def columns(found: Iterable) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, k) for c, k in zip(found, kinds, strict=True)], names=names)

    def told(found: list[tuple]) -> pa.RecordBatch:
        return columns(zip(*found, strict=True) if found else [[]] * len(kinds))

    def together(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found: list[tuple] = []
            wanted = [set(x) for x in batch.column("wanted").to_pylist()] if chosen else None
            if many is not None:
                for a in range(0, batch.num_rows, 256):
                    part = batch.slice(a, 256)
                    yield from map(columns, many(part.column("seq_id"), _points(part), held, wanted and wanted[a : a + 256]))
                continue
            for i, (seq_id, (x, begin, own)) in enumerate(zip(batch.column("seq_id").to_pylist(), _points(batch), strict=True)):
                some = None if wanted is None else wanted[i]
                for q, query in held:
                    if some is None or q in some:
                        found += [(q, seq_id, *row) for row in kernel(query, x, begin, own)]
                if len(found) > 20_000:
                    yield told(found)
                    found = []
            yield told(found)

    def by_query(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:  # in the order of queries
            for lo, hi in P.stretches(batch.column("query_id")):
                for a in range(lo, hi, 256):
                    part = batch.slice(a, min(256, hi - a))
                    q, ids, points = part.column("query_id")[0].as_py(), part.column("seq_id"), _points(part)
                    query = _points(part.slice(0, 1), "q_")[0][0]
                    if many is not None:
                        yield from map(columns, many(ids, points, [(q, query)], None))
                    else:
                        yield told([(q, s, *row) for s, one in zip(ids.to_pylist(), points, strict=True) for row in kernel(query, *one)])

    if held is not None:
        if candidates is not None and "wanted" in candidates.columns:
            points = points.join(candidates.hint("merge"), "seq_id")
        elif candidates is not None:
            points = points.join(candidates.groupBy("seq_id").agg(F.collect_set("query_id").alias("wanted")), "seq_id")
        return points.mapInArrow(together, schema)
    if candidates is not None and "wanted" in candidates.columns:
        candidates = candidates.select(F.explode("wanted").alias("query_id"), "seq_id")
    q = P.pack_points(queries, 1, 1 << 40).select(F.col("seq_id").alias("query_id"), *[F.col(c).alias(f"q_{c}") for c in ("begin", "own", "points", "vecs")])
    if candidates is None:  # all pairs are asked for
        candidates = q.select("query_id").join(points.select("seq_id").distinct(), F.lit(True))
    pairs = candidates.select("query_id", "seq_id").distinct().join(points, "seq_id").join(q.hint("merge"), "query_id")
    return pairs.mapInArrow(by_query, schema)


def _flat(points: list[tuple[np.ndarray, int, int]]) -> tuple[np.ndarray, ...]:
    """All points of a batch one behind the other: (points, sizes, first places, positions before, positions to answer for)."""
    size = np.array([len(x) for x, _, _ in points], np.int64)
    every = np.concatenate([x for x, _, _ in points]) if points else np.zeros((0, 1))
    return every, size, np.cumsum(size) - size, np.array([b for _, b, _ in points], np.int64), np.array([n for _, _, n in points], np.int64)


def found(ids: pa.Array, points: list[tuple[np.ndarray, int, int]], queries: list[tuple[str, np.ndarray]], some: list[set] | None, eps: float, swap: bool = True) -> Iterator[tuple]:
    """(query_id, seq_id, dist, offset) of all pairs of a batch within eps, all sequences together."""
    every, size, first, begin, own = _flat(points)
    line, of_point = Line(every), np.repeat(np.arange(len(ids)), size)
    for q, query in queries:
        wanted = np.ones(len(ids), bool) if some is None else np.array([q in x for x in some], bool)
        room = np.maximum(np.where(wanted, np.minimum(own, size - len(query) + 1), 0), 0)
        starts = line.starts(query, eps)
        if starts is None:
            seq = np.repeat(np.arange(len(ids)), room)
            starts = np.arange(len(seq)) - np.repeat(np.cumsum(room) - room, room) + first[seq]
        else:
            seq = of_point[starts]
            starts = starts[starts - first[seq] < room[seq]]
        hit, mean = least_means(query, every, starts, eps)
        good = np.flatnonzero(mean <= eps)
        hit, mean = hit[good], mean[good]
        of = np.searchsorted(first, hit, side="right") - 1
        order = np.lexsort((hit, mean, of))
        best = order[np.concatenate(([True], of[order][1:] != of[order][:-1]))] if len(order) else order
        if len(best):
            yield [q] * len(best), ids.take(pa.array(of[best])), mean[best], begin[of[best]] + hit[best] - first[of[best]] + 1
        for s in np.flatnonzero(wanted & (size < len(query)) & (begin == 0)).tolist() if swap else ():  # the query is the longer one
            d, at = K.least_mean(query, points[s][0], eps)
            if d <= eps:
                yield [q], ids.take(pa.array([s])), [d], [at + 1]


def _spans(ids: pa.Array, points: list[tuple[np.ndarray, int, int]], queries: list[tuple[str, np.ndarray]], some: list[set] | None, eps_list: list[float], alone: Callable) -> Iterator[tuple]:
    """(query_id, seq_id, eps, side, start, end) of all pairs of a batch; alone(query, points, begin, own) -> rows of a pair
    whose query is the longer one."""
    every, size, first, begin, own = _flat(points)
    for q, query in queries:
        wanted = np.ones(len(ids), bool) if some is None else np.array([q in x for x in some], bool)
        seq, eps, a, z = spans(query, every, first, np.where(wanted, np.minimum(own, size - len(query) + 1), 0), eps_list)
        if len(seq):
            move = begin[seq] - first[seq]
            yield [q] * len(seq), ids.take(pa.array(seq)), eps, ["data"] * len(seq), move + a + 1, move + z + len(query)
        for s in np.flatnonzero(wanted & (size < len(query)) & (begin == 0)).tolist():
            rows = alone(query, *points[s])
            if rows:
                yield [q] * len(rows), ids.take(pa.array([s] * len(rows))), *zip(*rows, strict=True)


def sequence_distance(points: DataFrame, queries: DataFrame, eps: float | None = None, candidates: DataFrame | None = None, limit: int = QUERY_POINTS, swap: bool = True) -> DataFrame:
    """(query_id, seq_id, dist, offset): least mean distance over all placements of the shorter on the longer sequence.

    With eps only pairs within it come out, and placements are given up as soon as their partial sum is too large.
    Without swap, a sequence shorter than the query has no distance.
    """

    def kernel(query, s, begin, own):
        s = s[: own + len(query) - 1]
        if len(s) < len(query) and (begin or not swap):  # the end of a long sequence: nothing fits behind its start
            return []
        if eps is not None:
            d, at = K.least_mean(query, s, eps)
            return [(d, begin + at + 1)] if d <= eps else []
        means = K.sliding_means(query, s)
        at = int(np.argmin(means))
        return [(float(means[at]), begin + at + 1)]

    rows = over(points, queries, kernel, "dist double, offset long", candidates, limit, None if eps is None else (lambda *x: found(*x, eps, swap)))
    best = F.min(F.struct("dist", "offset")).alias("best")
    return rows.groupBy("query_id", "seq_id").agg(best).select("query_id", "seq_id", "best.dist", "best.offset")


def scan(points: DataFrame, queries: DataFrame, eps_list: list[float], candidates: DataFrame | None = None, chunked: bool = True) -> DataFrame:
    """(query_id, seq_id, eps, side, start, end): the exact solution interval of every answer, in one pass for all eps.

    chunked: whether a sequence may have several rows, whose runs are then joined.
    """

    def kernel(query, s, begin, own):
        whole, s = len(s), s[: own + len(query) - 1]
        if begin and len(s) < len(query):
            return []
        means, k = K.sliding_means(query, s), min(len(query), len(s))
        side = "query" if len(query) > len(s) else "data"
        rows = []
        for eps in eps_list:
            at = np.flatnonzero(means <= eps)
            if len(at):
                cuts = np.flatnonzero(np.diff(at) > k) + 1
                move = begin if side == "data" else 0
                rows += [(eps, side, move + int(g[0]) + 1, move + int(g[-1]) + k) for g in np.split(at, cuts)]
                if side == "query":
                    rows.append((eps, "data", 1, whole))
        return rows

    rows = over(points, queries, kernel, "eps double, side string, start long, end long", candidates, many=lambda *x: _spans(*x, eps_list, kernel))
    return merge_intervals(rows, ["query_id", "seq_id", "eps", "side"]) if chunked else rows


def merge_intervals(spans: DataFrame, keys: list[str]) -> DataFrame:
    """Overlapping or touching (start, end) runs of equal keys become one: gaps and islands."""
    by = Window.partitionBy(*keys).orderBy("start", "end")
    reach = F.max("end").over(by.rowsBetween(Window.unboundedPreceding, -1))
    spans = spans.dropDuplicates([*keys, "start", "end"])  # equal rows would tie in the order
    marked = spans.withColumn("new", F.when(reach.isNull() | (F.col("start") > reach + 1), 1).otherwise(0)).withColumn("island", F.sum("new").over(by.rowsBetween(Window.unboundedPreceding, 0)))
    return marked.groupBy(*keys, "island").agg(F.min("start").alias("start"), F.max("end").alias("end")).drop("island")


def extract(points: DataFrame, spans: DataFrame) -> DataFrame:
    """The points that lie in the runs (play-back): a range join inside each sequence."""
    return points.join(spans, (points["seq_id"] == spans["seq_id"]) & points["pos"].between(spans["start"], spans["end"])).drop(spans["seq_id"])
