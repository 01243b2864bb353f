"""Turning raw values into points of the unit cube: scaling, smoothing, and fewer dimensions."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def reflected(x: Column) -> Column:
    """Folds the line into [0, 1]: up on even, down on odd unit intervals."""
    y = x - 2 * F.floor(x / 2)
    return F.when(y > 1, 2 - y).otherwise(y)


def start_byte(seq_id: Column, d: int) -> Column:
    """A start in [0, 1] from byte d of the id's digest."""
    return F.conv(F.substring(F.md5(seq_id.cast("string")), 2 * d + 1, 2), 16, 10).cast("int") / F.lit(255.0)


def unit_cube(points: DataFrame, bounds: tuple[list[float], list[float]] | None = None) -> DataFrame:
    """Scales each dimension to [0, 1], by given bounds or by the collection's own (one pass, one row to the driver)."""
    if bounds is None:
        n = points.select(F.size("vec")).first()[0]
        row = points.agg(*[f(F.col("vec")[d]) for f in (F.min, F.max) for d in range(n)]).first()
        bounds = list(row[:n]), list(row[n:])
    lo, span = F.array(*map(F.lit, bounds[0])), F.array(*[F.lit(float(b - a) or 1.0) for a, b in zip(*bounds, strict=True)])
    return points.withColumn("vec", F.zip_with(F.zip_with("vec", lo, lambda x, a: x - a), span, lambda x, s: x / s))


def moving_average(points: DataFrame, w: int) -> DataFrame:
    """Mean of w neighbouring points, full windows only; positions start anew at 1."""
    n = points.select(F.size("vec")).first()[0]
    by = Window.partitionBy("seq_id").orderBy("pos")
    mean = F.array(*[F.avg(F.col("vec")[d]).over(by.rowsBetween(0, w - 1)) for d in range(n)])
    return points.select("seq_id", "pos", mean.alias("vec"), F.count("*").over(by.rowsBetween(0, w - 1)).alias("full")).where(F.col("full") == w).drop("full")


def window_trail(series: DataFrame, w: int) -> DataFrame:
    """A one-dimensional series as a trail of w-dimensional points: each point holds w neighbouring values."""
    by = Window.partitionBy("seq_id").orderBy("pos")
    vec = F.array(*[F.lead(F.col("vec")[0], i).over(by) for i in range(w)])
    return series.select("seq_id", "pos", vec.alias("vec")).where(F.col("vec")[w - 1].isNotNull())


def _mapped(points: DataFrame, fn) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                x = fn(np.stack(b.column(2).to_numpy(zero_copy_only=False)))
                at = pa.array(np.arange(len(x) + 1) * x.shape[1], pa.int32())
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.ListArray.from_arrays(at, pa.array(x.ravel()))], names=["seq_id", "pos", "vec"])

    return points.select("seq_id", "pos", "vec").mapInArrow(run, "seq_id string, pos long, vec array<double>")


def haar(points: DataFrame, keep: int) -> DataFrame:
    """First Haar coefficients of each vector; orthonormal, so distances can only shrink."""
    from .kernels import haar as kernel

    return _mapped(points, lambda v: kernel(v, keep))


def dft(points: DataFrame, keep: int) -> DataFrame:
    """First `keep` Fourier coefficients (cosine and sine parts in turn) of each vector, in the JVM; distances only shrink."""
    n = points.select(F.size("vec")).first()[0]
    parts: list[Column] = []
    for k in range((keep + 2) // 2):
        for turn in ("cos", "sin") if k and 2 * k != n else ("cos",):
            norm = math.sqrt((1 if k == 0 or 2 * k == n else 2) / n)
            weights = F.array(*[F.lit(norm * (math.cos if turn == "cos" else math.sin)(2 * math.pi * k * i / n)) for i in range(n)])
            parts.append(F.aggregate(F.zip_with("vec", weights, lambda x, w: x * w), F.lit(0.0), lambda a, x: a + x))
    return points.withColumn("vec", F.array(*parts[:keep]))
