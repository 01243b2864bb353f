"""Reading and writing collections: Parquet, CSV, JSON, ORC; partitioned and bucketed output; synthetic trails."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.kernels import fractal_trail


def read_points(spark: SparkSession, path: str, kind: str = "parquet", dims: int | None = None) -> DataFrame:
    """Points from files with (seq_id, pos, vec), or with one column x_0, x_1, ... per dimension (CSV, flat files)."""
    if kind == "csv":
        if dims is None:
            raise ValueError("CSV needs the number of dimensions")
        schema = "seq_id string, pos long, " + ", ".join(f"x_{d} double" for d in range(dims))
        rows = spark.read.schema(schema).option("header", True).csv(path)
    elif kind == "json":
        rows = spark.read.schema("seq_id string, pos long, vec array<double>").json(path)
    else:
        rows = spark.read.format(kind).load(path)
    if "vec" not in rows.columns:
        flat = sorted((c for c in rows.columns if c.startswith("x_")), key=lambda c: int(c[2:]))
        rows = rows.withColumn("vec", F.array(*flat))
    return rows.select(F.col("seq_id").cast("string").alias("seq_id"), F.col("pos").cast("long").alias("pos"), F.col("vec").cast("array<double>").alias("vec"))


def flat(points: DataFrame, dims: int) -> DataFrame:
    """One column per dimension, which Parquet keeps ranges of and CSV can hold."""
    return points.select("seq_id", "pos", *[F.col("vec")[d].alias(f"x_{d}") for d in range(dims)])


def write_points(points: DataFrame, path: str, dims: int, kind: str = "parquet", partitions: int = 64) -> None:
    """Flat files, dealt by a hash of the sequence into directories (see `only`), in order of positions."""
    part = F.pmod(F.xxhash64(F.col("seq_id").cast("string")), F.lit(partitions)).cast("int")
    flat(points, dims).withColumn("part", part).repartition("part").sortWithinPartitions("part", "seq_id", "pos").write.mode("overwrite").format(kind).option("header", True).partitionBy("part").save(path)


def only(spark: SparkSession, path: str, seq_ids: list[str], partitions: int = 64) -> DataFrame:
    """The points of a few sequences out of `write_points` files; only their directories are read."""
    ids = spark.createDataFrame([(i,) for i in seq_ids], "seq_id string")
    parts = [r[0] for r in ids.select(F.pmod(F.xxhash64("seq_id"), F.lit(partitions)).cast("int")).distinct().collect()]
    rows = spark.read.parquet(path).where(F.col("part").isin(parts) & F.col("seq_id").isin(seq_ids))
    return rows.select("seq_id", "pos", F.array(*sorted((c for c in rows.columns if c.startswith("x_")), key=lambda c: int(c[2:]))).alias("vec"))


def save_bucketed(points: DataFrame, table: str, buckets: int = 64, path: str | None = None) -> None:
    """A table bucketed and sorted by sequence: joins and grouping by seq_id need no exchange. path: where its files go."""
    out = points.write.mode("overwrite").bucketBy(buckets, "seq_id").sortBy("seq_id", "pos")
    (out.option("path", path) if path else out).saveAsTable(table)


def fractal(spark: SparkSession, count: int = 1600, min_len: int = 56, max_len: int = 512, dims: int = 3, dev: float = 0.4, scale: float = 0.5, noise: str = "positive", seed: int = 42) -> DataFrame:
    """Synthetic trails by midpoint displacement. Each sequence has its own generator: order and partitions don't matter."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in batch.column(0).to_pylist():
                rng = np.random.Generator(np.random.PCG64([seed, i]))
                x = fractal_trail(rng, int(rng.integers(min_len, max_len + 1)), dims, dev, scale, noise == "centered")
                at = pa.array(np.arange(len(x) + 1) * dims, pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array([f"f{i}"] * len(x)), pa.array(np.arange(1, len(x) + 1)), pa.ListArray.from_arrays(at, pa.array(x.ravel()))], names=["seq_id", "pos", "vec"])

    return spark.range(count).mapInArrow(run, "seq_id string, pos long, vec array<double>")


def work_dir(spark: SparkSession, name: str) -> str:
    """A new folder that all executors share: under the cluster's checkpoint folder; a temporary one only where none is set."""
    import os
    import tempfile
    import uuid

    base = spark.conf.get("spark.checkpoint.dir", None) or f"file://{tempfile.gettempdir()}/trailsearch-work-{os.getuid()}"
    return f"{base}/{name}-{uuid.uuid4().hex}"
