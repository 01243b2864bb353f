"""Distances between points and boxes as columns (JVM side), and their SQL names."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def _sum(array: Column) -> Column:
    return F.aggregate(array, F.lit(0.0), lambda a, x: a + x)


def point_distance(a: Column, b: Column) -> Column:
    """Euclidean distance of two vectors."""
    return F.sqrt(_sum(F.zip_with(a, b, lambda x, y: (x - y) * (x - y))))


def similarity(distance: Column, dims: int) -> Column:
    """1 for distance 0, 0 for the diagonal of the unit cube."""
    return F.lit(1.0) - distance / F.sqrt(F.lit(float(dims)))


def box_gap(lo_a: Column, hi_a: Column, lo_b: Column, hi_b: Column) -> Column:
    """Distance of two boxes given by arrays of corners; 0 if they meet. Points are boxes with equal corners."""
    apart = F.zip_with(F.zip_with(lo_b, hi_a, lambda x, y: x - y), F.zip_with(lo_a, hi_b, lambda x, y: x - y), lambda x, y: F.greatest(F.lit(0.0), x, y))
    return F.sqrt(_sum(F.transform(apart, lambda x: x * x)))


def box_gap_flat(a: Sequence[tuple[Column, Column]], b: Sequence[tuple[Column, Column]]) -> Column:
    """The same for corners in columns of their own, (low, high) per dimension: plain arithmetic in generated code."""
    total = F.lit(0.0)
    for (lo_a, hi_a), (lo_b, hi_b) in zip(a, b, strict=True):
        apart = F.greatest(F.lit(0.0), lo_b - hi_a, lo_a - hi_b)
        total = total + apart * apart
    return F.sqrt(total)


def cost_per_point(lo: Column, hi: Column, n: Column, pad: float) -> Column:
    """Estimated page reads of a box per point: the product of padded sides by the number of points."""
    sides = F.zip_with(hi, lo, lambda x, y: x - y + pad)
    return F.aggregate(sides, F.lit(1.0), lambda a, x: a * x) / n


def register(spark: SparkSession) -> None:
    """seq_dist, seq_similarity, mbr_dist, mcost as SQL functions, seq_min_mean_dist (Arrow), and two table functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION seq_dist(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION seq_similarity(d DOUBLE, n INT) RETURNS DOUBLE RETURN 1D - d / sqrt(n)")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION mbr_dist(lo_a ARRAY<DOUBLE>, hi_a ARRAY<DOUBLE>, lo_b ARRAY<DOUBLE>, hi_b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN "
        "sqrt(aggregate(transform(zip_with(zip_with(lo_b, hi_a, (x, y) -> x - y), zip_with(lo_a, hi_b, (x, y) -> x - y), (x, y) -> greatest(0D, x, y)), x -> x * x), 0D, (s, x) -> s + x))"
    )
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION mcost(lo ARRAY<DOUBLE>, hi ARRAY<DOUBLE>, n BIGINT, pad DOUBLE) RETURNS DOUBLE RETURN aggregate(zip_with(hi, lo, (x, y) -> x - y + pad), 1D, (s, x) -> s * x) / n")

    @F.pandas_udf("double")
    def seq_min_mean_dist(a: pd.Series, b: pd.Series) -> pd.Series:
        from trailsearch.functions.kernels import sliding_means

        return pd.Series([float(sliding_means(np.stack(x), np.stack(y)).min()) if len(x) and len(y) else None for x, y in zip(a, b, strict=True)])

    @F.pandas_udf("array<double>")
    def mbr_agg(v: pd.Series) -> list[float]:
        x = np.stack(v)
        return [*x.min(0).tolist(), *x.max(0).tolist()]

    @F.udtf(returnType="mbr_no int, start bigint, n bigint, lo array<double>, hi array<double>")
    class CutSequence:
        def eval(self, points: list, pad: float, max_points: int):
            from trailsearch.functions.kernels import greedy_cut

            x = np.array(points, float)
            if len(x):
                at = np.concatenate((np.flatnonzero(greedy_cut(x, np.array([0, len(x)]), pad, max_points)), [len(x)]))
                for k, (a, b) in enumerate(zip(at[:-1].tolist(), at[1:].tolist(), strict=True)):
                    yield k + 1, a + 1, b - a, x[a:b].min(0).tolist(), x[a:b].max(0).tolist()

    @F.udtf(returnType="curve string, cell_x int, cell_y int, curve_key bigint")
    class CurveCells:
        def eval(self, bits: int):
            from trailsearch.sources.curves import curve_cells

            yield from curve_cells(bits)

    spark.udf.register("seq_min_mean_dist", seq_min_mean_dist)
    spark.udf.register("mbr_agg", mbr_agg)
    spark.udtf.register("cut_sequence", CutSequence)
    spark.udtf.register("curve_cells", CurveCells)
