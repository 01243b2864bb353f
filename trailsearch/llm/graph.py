"""Connected components of a distributed edge list, without collecting nodes, edges or labels."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpointed


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """One round: each node hands its neighbours (the larger ones, or the smaller ones and itself) to the least of them."""
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    if not large:
        both = both.where(F.col("b") < F.col("a"))
    least = both.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
    moved = (both.where(F.col("b") > F.col("a")) if large else both).join(least, "a").select(F.col("b").alias("x"), "m")
    if not large:
        moved = moved.unionByName(least.select(F.col("a").alias("x"), "m"))
    return moved.where(F.col("x") != F.col("m")).select(F.greatest("x", "m").alias("a"), F.least("x", "m").alias("b")).distinct()


def components(edges: DataFrame, limit: int = 60) -> DataFrame:
    """(node, root) for all nodes of edges (a, b): root is the least node of the component.

    Alternating star rounds; each is written to the shared folder, so a lost executor costs no more than one round. It
    ends when a round changes nothing, which a count and an order-free hash tell.
    """
    edges = checkpointed(edges.where(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    mark = lambda e: tuple(e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
    before = mark(edges)
    for _ in range(limit):
        edges = checkpointed(_star(_star(edges, True), False))
        now = mark(edges)
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
