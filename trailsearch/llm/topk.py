"""Exact top-k inner products by norm-bucketed retrieval.

All candidates are ordered by length, longest first, and cut into blocks; inside a block into buckets. A query first
meets the block of the longest ones, which gives it a k-th best score to beat. It then goes only to the blocks whose
longest vector could reach that score (length pruning of whole blocks), and there through the buckets from long to
short: score / (query length * longest of the bucket) is the cosine that a candidate of the bucket must reach. Above 1
no later bucket can matter. Else the bucket's share that is long enough is scanned, or, if the cosine is high, only the
candidates whose coordinates lie in the ranges that such a cosine allows for the query's largest coordinates (coordinate
pruning). Survivors are verified by exact integer products.

Queries and candidates meet in cells (candidate block, query block) of bounded size, and only in those that some query
needs, so memory does not grow with either side; only the k best per query and cell travel on.
Vectors that are null or hold a null or non-finite component are left out as both query and candidate, and so are rows
with a null id; only vectors of equal size are compared. Repeated rows are candidates of their own (never of their own
id). No rows, no result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import checkpointed, table

BUCKET, BLOCK_ROWS, QUERY_ROWS = 512, 8192, 2048
#: Local cosine above which the coordinate ranges are looked up; below, a bucket is scanned by length.
COORDINATE_COSINE = 0.35
FOCUS = 3


def vectors(rows: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = 256) -> DataFrame:
    """(vec_id, v array<long>) with floor(scale * x) of each component x as double; unusable vectors and null ids go."""
    x = F.col(vector_col).cast("array<double>")
    usable = F.col(id_col).isNotNull() & x.isNotNull() & F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) != float("inf")))
    return rows.where(F.coalesce(usable, F.lit(False))).select(F.col(id_col).cast("long").alias("vec_id"), F.transform(x, lambda e: F.floor(e * scale)).alias("v"))


def cell_top_k(cand: np.ndarray, cand_id: np.ndarray, query: np.ndarray, query_id: np.ndarray, k: int, least: np.ndarray | None = None) -> tuple[list, list, list]:
    """The k best candidates of each query (never itself; ties to the smaller id), with pruning. least: a score that each
    query's candidates must reach (NaN: none is known)."""
    cand_f = cand.astype(np.float64)
    length = np.sqrt((cand_f**2).sum(1))
    order = np.lexsort((cand_id, -length))
    cand, cand_f, cand_id, length = cand[order], cand_f[order], cand_id[order], length[order]
    direction = cand_f / np.where(length > 0, length, 1)[:, None]
    starts = list(range(0, len(cand), BUCKET))
    out_q, out_c, out_s = [], [], []
    least = np.full(len(query), np.nan) if least is None else least
    for q, qid, known in zip(query, query_id, least, strict=True):
        qf = q.astype(np.float64)
        ql = float(np.sqrt((qf**2).sum()))
        best_s, best_c = np.zeros(0, np.int64), np.zeros(0, np.int64)
        focus = np.argsort(-np.abs(qf), kind="stable")[:FOCUS]
        for a in starts:
            b = min(a + BUCKET, len(cand))
            floor_ = best_s[-1] if len(best_s) >= k else None if np.isnan(known) else known
            picked = np.arange(a, b)
            if floor_ is not None and ql > 0:
                if floor_ > 0 and floor_ > ql * length[a] * (1 + 1e-12) + 1e-6:
                    break
                cosine = floor_ / (ql * length[a]) - 1e-9 if length[a] > 0 else -1.0
                if cosine > 0:
                    b = a + int(np.searchsorted(-length[a:b], -(floor_ / ql) * (1 - 1e-12) + 1e-6, side="right"))
                    picked = np.arange(a, b)
                if cosine > COORDINATE_COSINE:
                    ok = np.ones(b - a, bool)
                    for f in focus:  # cos(x - y) bounds the product of two unit vectors by their f-th coordinates
                        x, y = qf[f] / ql, direction[a:b, f]
                        ok &= x * y + np.sqrt(max(0.0, 1 - x * x)) * np.sqrt(np.maximum(0.0, 1 - y * y)) >= cosine - 1e-9
                    picked = picked[ok]
            if not len(picked):
                continue
            score = cand[picked] @ q
            ids = cand_id[picked]
            keep = ids != qid
            if floor_ is not None:
                keep &= score >= floor_
            score, ids = np.concatenate((best_s, score[keep])), np.concatenate((best_c, ids[keep]))
            top = np.lexsort((ids, -score))[:k]
            best_s, best_c = score[top], ids[top]
        out_q += [qid] * len(best_s)
        out_c += best_c.tolist()
        out_s += best_s.tolist()
    return out_q, out_c, out_s


def top_k(candidates: DataFrame, queries: DataFrame, k: int = 5, cand_blocks: int | None = None, query_blocks: int | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score) for `vectors` rows on both sides. Block counts default to counts / block sizes."""
    cand_blocks = cand_blocks or max(1, -(-candidates.count() // BLOCK_ROWS))
    query_blocks = query_blocks or max(1, -(-queries.count() // QUERY_ROWS))
    length = F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x.cast("double") * x))
    placed = candidates.withColumn("length", length).repartitionByRange(cand_blocks, F.desc("length"), "vec_id").withColumn("c", F.spark_partition_id())
    placed = checkpointed(placed)  # a block's number must not depend on a second sample
    asked = queries.withColumn("length", length).withColumn("q", F.pmod(F.xxhash64("vec_id"), F.lit(query_blocks)).cast("int"))
    by = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")

    def cell(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if a.empty or b.empty:
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []}, dtype="int64")
        out: list = [[], [], []]
        for size, rows in b.groupby(b["query"].map(len)):  # a product needs equal sizes
            same = a[a["v"].map(len) == size]
            if len(same) and size:
                for o, x in zip(out, cell_top_k(np.stack(same["v"]), same["vec_id"].to_numpy(), np.stack(rows["query"]), rows["query_id"].to_numpy(), k, rows["least"].to_numpy(float)), strict=True):
                    o += x
        return pd.DataFrame(dict(zip(("query_id", "vec_id", "score"), out, strict=True)), dtype="int64")

    def met(left: DataFrame, right: DataFrame) -> DataFrame:
        """The k best of each (query, block) of right: (vec_id, v, least, q, c)."""
        right = right.select(F.col("vec_id").alias("query_id"), F.col("v").alias("query"), "least", F.col("q").alias("to_q"), F.col("c").alias("to_c"))
        cells = left.select("vec_id", "v", "c").join(right.select(F.col("to_c").alias("c"), F.col("to_q").alias("q")).distinct(), "c")
        return cells.groupBy("c", "q").cogroup(right.groupBy("to_c", "to_q")).applyInPandas(cell, "query_id long, vec_id long, score long")

    unknown = F.lit(None).cast("double")
    best = met(placed.where("c = 0"), asked.select("vec_id", "v", unknown.alias("least"), "q", F.lit(0).alias("c")))
    if cand_blocks > 1:
        best = checkpointed(best)
        least = best.withColumn("rank", F.row_number().over(by)).where(F.col("rank") == k).groupBy(F.col("query_id").alias("vec_id")).agg(F.max("score").cast("double").alias("least"))
        tops = placed.groupBy("c").agg(F.max("length").alias("top")).agg(F.collect_list(F.struct("c", "top")).alias("tops"))  # a number per block
        known = asked.join(least, "vec_id", "left").join(F.broadcast(tops), F.lit(True))
        near = F.filter("tops", lambda t: (t["c"] > 0) & (F.col("least").isNull() | (F.col("least") <= F.col("length") * t["top"] * (1 + 1e-12) + 1e-6)))
        best = best.unionByName(met(placed.where("c > 0"), known.select("vec_id", "v", "least", "q", F.explode(F.transform(near, lambda t: t["c"])).alias("c"))))
    return best.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op4_norm_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = vectors(table(spark, sf_dir, "embeddings"))
    return top_k(rows, rows.where(F.col("vec_id") % 50 == 0))


OP4_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x::DOUBLE))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e::DOUBLE[], c.e::DOUBLE[])::BIGINT AS score
  FROM v q JOIN v c ON c.vec_id <> q.vec_id AND len(c.e) = len(q.e) WHERE q.vec_id % 50 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
