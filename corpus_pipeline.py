"""Corpus pipeline: five stages over `documents`, each written as Parquet and read again by the next.

Language ID drops documents without a recognisable language; the near-duplicate join keeps one document of each group;
suffix-array dedup removes repeated passages; decontamination drops documents that hold benchmark items; BPE encoding
turns what is left into token ids. Each stage works on all that its predecessor kept and returns the columns of
`documents`, except the last.

Rows with a null doc_id go in the first stage, and so do null texts, empty texts and texts without a letter, as they have
no language. Rows that repeat a doc_id with the same text are one document; with different texts they are documents of
their own until the decontamination stage, which drops all rows of a doc_id that leaks. Ties between near duplicates go
to the least doc_id. Extra columns, whatever their names, come out as they went in, up to the last stage. An empty
`documents` table gives an empty result, an empty `benchmark` drops nothing.

What lies between the stages is written to the shared folder and stays until the returned rows have been read; `clear`
removes it.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailsearch.llm import language, latent, neardup, suffixes, transducer
from trailsearch.llm.common import shared_dir, table


def packed(docs: DataFrame) -> DataFrame:
    """doc_id, text, and all other columns in one struct, so that no name can clash on the way."""
    return docs.select("doc_id", "text", F.struct(*[c for c in docs.columns if c not in ("doc_id", "text")], F.lit(0).alias("_")).alias("others"))


def unpacked(rows: DataFrame, columns: list[str]) -> DataFrame:
    return rows.select(*[c if c in ("doc_id", "text") else F.col(f"others.`{c}`").alias(c) for c in columns])


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents whose language is not recognised (no letters, or far from every profile). Null ids go too."""
    rows = docs.where("doc_id IS NOT NULL")
    said = language.predict(packed(rows), language.learn(rows), keep=("text", "others"))
    return unpacked(said.where((F.col("lang_pred") != "und") & (F.col("score") >= language.LEAST_SCORE)), docs.columns)


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each class of near duplicates, the one of least doc_id (see `neardup.one_of_each_class`)."""
    return neardup.one_of_each_class(docs).select(*docs.columns)


def remove_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes every byte of a passage that starts earlier in the corpus; texts that were repeats as a whole go."""
    kept = suffixes.drop_repeats(packed(docs), keep=("others",))
    out = unpacked(kept.where((F.length("text") > 0) | (F.col("n_removed") == 0)), docs.columns)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark item or a paraphrase of one."""
    leaks = latent.find_leaks(docs, table(spark, sf_dir, "benchmark")).select("doc_id").distinct()
    return docs.join(leaks, "doc_id", "left_anti").select(*docs.columns)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document, and digests of the ids and of the decoded text."""
    return transducer.digests(docs)


STAGES = [
    ("language_id", keep_known_languages),
    ("near_duplicates", keep_one_of_each_group),
    ("suffix_dedup", remove_repeated_passages),
    ("decontamination", drop_benchmark_leaks),
    ("bpe_encoding", encode_tokens),
]

#: The stages learn models and sort suffixes: not expressible in SQL, tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to `documents`; what lies between them is written to the shared folder."""
    docs, base = table(spark, sf_dir, "documents"), f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs.write.parquet(f"{base}/{k}-{name}")
            docs = spark.read.parquet(f"{base}/{k}-{name}")
            if k:  # the stage before last is no longer read
                removed(spark, f"{base}/{k - 1}-{STAGES[k - 1][0]}")
    return docs


def removed(spark: SparkSession, path: str) -> None:
    """Deletes a folder by the file system that it lies on."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def clear(spark: SparkSession) -> None:
    """Deletes what runs of the pipeline have left in the shared folder. Only for rows that have been read."""
    base = spark._jvm.org.apache.hadoop.fs.Path(shared_dir(spark))
    system = base.getFileSystem(spark._jsc.hadoopConfiguration())
    for found in system.globStatus(spark._jvm.org.apache.hadoop.fs.Path(base, "pipeline-*")) or []:
        system.delete(found.getPath(), True)
