"""Reading the tables and turning Python kernels over Arrow batches into DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder for checkpoints that all executors share: the cluster's; one of our own only where none is set."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        import os
        import tempfile

        path = f"file://{tempfile.gettempdir()}/trailsearch-checkpoints-{os.getuid()}"
    return path


def checkpointed(df: DataFrame) -> DataFrame:
    """Cuts the lineage through the shared folder, so that a lost executor loses nothing."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_dir(df.sparkSession))
    return df.checkpoint(eager=True)


def string_of(column: str):
    return F.coalesce(F.col(column), F.lit(""))


def trimmed(run):
    """The kernel, giving its memory back to the machine at its end: Python workers live on for the next stage's tasks."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            import ctypes
            import gc

            import pyarrow

            gc.collect()
            pyarrow.default_memory_pool().release_unused()
            try:
                ctypes.CDLL(None).malloc_trim(0)
            except (OSError, AttributeError):  # another C library keeps its own rules
                pass

    return wrapped
