"""Query draws and the experiments: sweeps over thresholds, methods, pads, layouts and views."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import bounds, cut, distance

EPS_GRID = [round(0.05 * i, 2) for i in range(1, 11)]


def draw_queries(points: DataFrame, count: int = 20, seed: int = 42, min_len: int = 12, max_len: int = 40) -> DataFrame:
    """`count` random stretches: sequences in order of a digest of (id, seed); lengths and offsets from its further bytes.

    Only the ids and lengths of sequences are ranked; what is fetched is bounded by `count`.
    """
    digest = F.md5(F.concat(F.col("seq_id"), F.lit(f"|{seed}")))
    number = lambda a: F.conv(F.substring("digest", a, 6), 16, 10).cast("long")
    sizes = points.groupBy("seq_id").agg(F.count("*").alias("m")).withColumn("digest", digest)
    picked = sizes.orderBy("digest", "seq_id").limit(count)
    picked = picked.withColumn("k", F.least(F.col("m"), F.lit(min_len) + number(9) % (max_len - min_len + 1))).withColumn("off", number(17) % (F.col("m") - F.col("k") + 1))
    rows = points.join(F.broadcast(picked.select("seq_id", "k", "off")), "seq_id").where((F.col("pos") > F.col("off")) & (F.col("pos") <= F.col("off") + F.col("k")))
    return rows.select(F.concat(F.lit("q"), "seq_id").alias("seq_id"), (F.col("pos") - F.col("off")).alias("pos"), "vec")


def eps_table(df: DataFrame, eps_list: list[float]) -> DataFrame:
    return df.sparkSession.createDataFrame([(e,) for e in eps_list], "eps double")


def pair_table(points: DataFrame, queries: DataFrame, boxes: DataFrame, query_boxes: DataFrame, slide: str = "shorter") -> DataFrame:
    """(query_id, seq_id, qlen, slen, bound_gap, bound_norm, dist) of all pairs: what all measures of selection need.

    slide: as in `bounds`; with 'query' a pair without a second bound is left out.
    """
    b = bounds.sequence_bounds(boxes, query_boxes, slide=slide)
    if slide == "query":
        b = b.where(F.col("bound_norm") < float("inf"))
    return b.join(distance.sequence_distance(points, queries), ["query_id", "seq_id"])


def interval_table(points: DataFrame, queries: DataFrame, boxes: DataFrame, query_boxes: DataFrame, eps_list: list[float], chunked: bool = True, slide: str = "shorter") -> DataFrame:
    """Measures of the estimated intervals of all kept pairs, on the sequence, and on the query where it is the longer one.

    points, boxes: packed or not; chunked: whether a packed sequence may have several rows; slide: as in `bounds`, with
    'query' on the sequence only.
    """
    from ..operators import packed
    from .metrics import interval_measures

    total = F.sum("own") if packed.is_packed(points) else F.count("*")
    sizes = points.groupBy("seq_id").agg(total.alias("total"))
    asked = queries.groupBy(F.col("seq_id").alias("query_id")).agg(F.count("*").alias("k"))
    exact = distance.scan(points, queries, eps_list, chunked=chunked)
    if slide == "query":
        exact = exact.where("side = 'data'")
    return interval_measures(exact, bounds.intervals(boxes, query_boxes, eps_list, chunked=chunked, slide=slide), sizes, asked)


def timed(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def stored(points: DataFrame, path: str, dims: int = 3):
    """What scan and search read: (packed points, packed index), both written to files and opened again."""
    from ..operators import packed
    from . import index as ix

    points.write.mode("overwrite").parquet(f"{path}/rows")  # so that a view is worked out once
    points = points.sparkSession.read.parquet(f"{path}/rows")
    files = max(points.sparkSession.sparkContext.defaultParallelism, points.count() // 1_000_000)  # so that small collections keep all cores busy
    packed.pack_points(points).repartition(files).write.mode("overwrite").parquet(f"{path}/points")
    ix.build_packed(cut.cut(points), f"{path}/boxes", dims, files=files)
    return points.sparkSession.read.parquet(f"{path}/points"), ix.open_packed(points.sparkSession, f"{path}/boxes", dims)


def response_ratio(sequences: DataFrame, index, queries: DataFrame, eps: float, repeats: int = 3, warm: bool = True) -> dict[str, float]:
    """Median seconds of the scan (distances and intervals) and of the search (both prunings and intervals), and the
    ratio. Both read stored rows of whole sequences and move nothing; the queries are fetched and cut within the time."""
    from . import search

    runs = {"scan_s": lambda: distance.scan(sequences, queries, [eps], chunked=index.chunked), "search_s": lambda: search.intervals(index, queries, eps)}
    for run in runs.values() if warm else ():
        timed(run())
    out = {}
    for name, run in runs.items():
        took = []
        for _ in range(repeats):
            began = time.perf_counter()
            timed(run())
            took.append(time.perf_counter() - began)
        out[name] = sorted(took)[repeats // 2]
    return {**out, "ratio": out["scan_s"] / out["search_s"]}


def pad_sweep(points: DataFrame, queries: DataFrame, pads: list[float], eps: float, max_points: int = cut.MAX_POINTS) -> DataFrame:
    """(pad, boxes, avg_cost, pruning) for each pad of the cutting cost."""
    from .metrics import average_cost, pruning_rates

    out = None
    for pad in pads:
        boxes, q = cut.cut(points, pad, max_points), cut.cut(queries, pad, max_points)
        rate = pruning_rates(pair_table(points, queries, boxes, q), [eps]).groupBy("eps").agg(F.avg("pr_norm").alias("pr_norm"))
        row = average_cost(boxes, pad).crossJoin(rate).select(F.lit(pad).alias("pad"), "boxes", "avg_cost", "pr_norm")  # one row each
        out = row if out is None else out.unionByName(row)
    return out
