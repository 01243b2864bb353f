"""Measures of accuracy and cost."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import cost_per_point
from .workload import eps_table


def rate(total: Column, retrieved: Column, relevant: Column) -> Column:
    """Share of what can be pruned that is pruned; null if nothing can."""
    return F.when(total > relevant, (total - retrieved) / (total - relevant))


def selection_counts(pairs: DataFrame, eps_list: list[float]) -> DataFrame:
    """(query_id, eps, total, by_gap, by_norm, relevant, missed): one pass over the pairs for all thresholds."""
    within = lambda c: F.sum(F.when(F.col(c) <= F.col("eps"), 1).otherwise(0))
    missed = F.sum(F.when((F.col("dist") <= F.col("eps")) & ((F.col("bound_norm") > F.col("eps") + 1e-9) | (F.col("bound_gap") > F.col("eps") + 1e-9)), 1).otherwise(0))
    each = pairs.join(F.broadcast(eps_table(pairs, eps_list)), F.lit(True))
    return each.groupBy("query_id", "eps").agg(F.count("*").alias("total"), within("bound_gap").alias("by_gap"), within("bound_norm").alias("by_norm"), within("dist").alias("relevant"), missed.alias("missed"))


def pruning_rates(pairs: DataFrame, eps_list: list[float]) -> DataFrame:
    c = selection_counts(pairs, eps_list)
    return c.select("*", rate(F.col("total"), F.col("by_gap"), F.col("relevant")).alias("pr_gap"), rate(F.col("total"), F.col("by_norm"), F.col("relevant")).alias("pr_norm"))


def false_dismissals(pairs: DataFrame, eps_list: list[float]) -> DataFrame:
    """Answers that a bound would lose, per threshold; must be 0."""
    return selection_counts(pairs, eps_list).groupBy("eps").agg(F.sum("missed").alias("missed"), F.sum("relevant").alias("relevant"))


def pruning_rollup(pairs: DataFrame, eps_list: list[float]) -> DataFrame:
    """(method, eps, pruned, prunable, pooled): pooled over queries, with subtotals per method and overall."""
    c = selection_counts(pairs, eps_list)
    long = c.select("query_id", "eps", "total", "relevant", F.explode(F.array(F.struct(F.lit("gap").alias("method"), F.col("by_gap").alias("kept")), F.struct(F.lit("norm").alias("method"), F.col("by_norm").alias("kept")))).alias("m")).select("*", "m.*")
    return long.rollup("method", "eps").agg(F.sum(F.col("total") - F.col("kept")).alias("pruned"), F.sum(F.col("total") - F.col("relevant")).alias("prunable")).withColumn("pooled", F.when(F.col("prunable") > 0, F.col("pruned") / F.col("prunable")))


def pruning_pivot(pairs: DataFrame, eps_list: list[float]) -> DataFrame:
    """A row per query, a column per threshold: the rate of the second bound."""
    return pruning_rates(pairs, eps_list).groupBy("query_id").pivot("eps", eps_list).agg(F.first("pr_norm"))


def interval_points(spans: DataFrame, keys: list[str]) -> DataFrame:
    return spans.groupBy(*keys).agg(F.sum(F.col("end") - F.col("start") + 1).alias("points"))


def interval_measures(exact: DataFrame, estimated: DataFrame, sizes: DataFrame, asked: DataFrame | None = None) -> DataFrame:
    """(query_id, seq_id, eps, side, total, scan, norm, both, si_rate, recall) of sequences that the estimate keeps.

    exact, estimated: merged runs per (query_id, seq_id, eps, side). sizes: (query_id, seq_id, side, total),
    or with asked (query_id, k), the lengths of the queries, (seq_id, total) of the sequences. Lengths of overlaps come from a join of runs, not of points.
    """
    keys = ["query_id", "seq_id", "eps", "side"]
    a = exact.select(*keys, F.col("start").alias("a1"), F.col("end").alias("a2"))
    overlap = estimated.join(a, keys).select(*keys, F.greatest(F.lit(0), F.least("end", "a2") - F.greatest("start", "a1") + 1).alias("o")).groupBy(*keys).agg(F.sum("o").alias("both"))
    scan, norm = (interval_points(x, keys).withColumnRenamed("points", n) for x, n in ((exact, "scan"), (estimated, "norm")))
    rows = norm.join(scan, keys, "full").join(overlap, keys, "left").na.fill(0, ["norm", "scan", "both"])
    if asked is None:
        rows = rows.join(sizes, ["query_id", "seq_id", "side"])
    else:
        rows = rows.join(sizes, "seq_id").join(asked, "query_id").withColumn("total", F.when(F.col("side") == "query", F.col("k")).otherwise(F.col("total")))
    return rows.select(*keys, "total", "scan", "norm", "both", rate(F.col("total"), F.col("norm"), F.col("scan")).alias("si_rate"), F.when(F.col("scan") > 0, F.col("both") / F.col("scan")).alias("recall"), F.when(F.col("norm") > 0, F.col("both") / F.col("norm")).alias("precision"))


def interval_summary(measures: DataFrame) -> DataFrame:
    """Per threshold: means over pairs, and pooled over points."""
    return measures.groupBy("eps").agg(
        F.avg("si_rate").alias("si_rate"), F.avg("recall").alias("recall"), F.avg("precision").alias("precision"),
        (F.sum(F.col("total") - F.col("norm")) / F.sum(F.col("total") - F.col("scan"))).alias("si_rate_pooled"),
        (F.sum("both") / F.sum("scan")).alias("recall_pooled"), F.count("*").alias("pairs"),
    )


def tightness(pairs: DataFrame) -> DataFrame:
    """Mean share of the distance that each bound reaches, over pairs at a distance."""
    far = pairs.where(F.col("dist") > 0)
    return far.agg(F.avg(F.col("bound_gap") / F.col("dist")).alias("gap"), F.avg(F.col("bound_norm") / F.col("dist")).alias("norm"), F.count("*").alias("pairs"))


def average_cost(boxes: DataFrame, pad: float) -> DataFrame:
    """Boxes and their mean cost per point."""
    return boxes.agg(F.count("*").alias("boxes"), F.avg(cost_per_point(F.col("lo"), F.col("hi"), F.col("n"), pad)).alias("avg_cost"), F.sum("n").alias("points"))


def storage_ratio(boxes: DataFrame, points: DataFrame, dims: int) -> DataFrame:
    """Numbers stored for boxes (corners, start, count) per number stored for points."""
    b, p = boxes.agg(F.count("*").alias("boxes")), points.agg(F.count("*").alias("points"), F.approx_count_distinct("seq_id").alias("sequences"))
    return b.crossJoin(p).withColumn("ratio", F.col("boxes") * (2 * dims + 2) / (F.col("points") * dims))  # one row each


def phase_counts(pairs: DataFrame, eps: float) -> DataFrame:
    """How many pairs each phase leaves."""
    within = lambda c: F.sum(F.when(F.col(c) <= eps, 1).otherwise(0))
    return pairs.agg(F.count("*").alias("pairs"), within("bound_gap").alias("after_gap"), within("bound_norm").alias("after_norm"), within("dist").alias("answers"), F.countDistinct(F.when(F.col("bound_norm") <= eps, F.col("seq_id"))).alias("sequences"))
