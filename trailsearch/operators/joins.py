"""Joins and set operations between answers, points and boxes that Spark has no operator of its own for."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def latest_box(points: DataFrame, boxes: DataFrame) -> DataFrame:
    """As-of join: each point with the last box of its sequence that starts at or before it (null before the first).

    Both sides are put in one order and the last box is carried on, so no pair of point and box is formed.
    """
    marks = boxes.select("seq_id", F.col("start").alias("pos"), F.lit(0).alias("kind"), F.lit(None).cast("array<double>").alias("vec"), "mbr_no")
    rows = points.select("seq_id", "pos", F.lit(1).alias("kind"), "vec", F.lit(None).cast("long").alias("mbr_no"))
    by = Window.partitionBy("seq_id").orderBy("pos", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return rows.unionByName(marks).withColumn("mbr_no", F.last("mbr_no", ignorenulls=True).over(by)).where("kind = 1").select("seq_id", "pos", "vec", "mbr_no")


def overlaps(a: DataFrame, b: DataFrame) -> DataFrame:
    """(query_a, query_b, seq_id, start, end): where the stretches of two answers lie over each other in a sequence."""
    x = a.select("seq_id", F.col("query_id").alias("query_a"), F.col("start").alias("a1"), F.col("end").alias("a2"))
    y = b.select("seq_id", F.col("query_id").alias("query_b"), F.col("start").alias("b1"), F.col("end").alias("b2"))
    hit = x.join(y, "seq_id").where((F.col("a1") <= F.col("b2")) & (F.col("b1") <= F.col("a2")))
    return hit.select("query_a", "query_b", "seq_id", F.greatest("a1", "b1").alias("start"), F.least("a2", "b2").alias("end"))


def dropped(before: DataFrame, after: DataFrame) -> DataFrame:
    """Pairs (query_id, seq_id) that the later phase removes."""
    return before.select("query_id", "seq_id").exceptAll(after.select("query_id", "seq_id"))


def agreed(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs that two methods both return."""
    return a.select("query_id", "seq_id").intersect(b.select("query_id", "seq_id"))


def pruned(sequences: DataFrame, answers: DataFrame) -> DataFrame:
    """Sequences that no query kept."""
    return sequences.select("seq_id").distinct().join(answers.select("seq_id"), "seq_id", "left_anti")
