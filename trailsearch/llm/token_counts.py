"""Token counts by the whole-token shortcut.

Offline proof: every vocabulary string that is one pre-token and merges into its own id alone is worth one token
wherever it stands as a pre-token. Such pre-tokens are counted at once; only the rest are merged.

Null texts count as empty (no bytes, no tokens), repeated rows are counted each, extra columns are ignored, an empty
table gives an empty result. Texts are never cut.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe
from .common import table, trimmed

LIMIT = 512
SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"


def counter(name: str, whole: frozenset[str] | None = None):
    """A function texts -> tokens of each. whole: the proven strings; proven here if they are not given."""
    model = bpe.vocabulary(name)
    whole = frozenset(bpe.whole_tokens(name)) if whole is None else whole

    def many(pieces: list[str]) -> list[int]:
        words, per = bpe.pre_tokens_of(pieces, model)
        rest = [i for i, w in enumerate(words) if w not in whole]
        counts = np.ones(len(words), np.int64)
        if rest:
            counts[rest] = model.merge_many([words[i].encode() for i in rest])[1]
        if per is not None:
            total = np.concatenate(([0], np.cumsum(counts)))
            end = np.cumsum(per)
            counts = total[end] - total[end - per]
        return counts.tolist()

    memory: dict = {}
    return lambda texts: [sum(x) for x in bpe.each_text(texts, model, many, lambda _: 1, memory)]


def token_counts(docs: DataFrame, limit: int = LIMIT, vocabulary: str = bpe.VOCABULARY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: bytes, tokens, and whether it has more than `limit` tokens. No shuffle.

    The proof is done once, before the texts are read, and its strings are broadcast: no more than the vocabulary has.
    """
    proven = docs.sparkSession.sparkContext.broadcast(frozenset(bpe.whole_tokens(vocabulary)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(vocabulary, proven.value)
        for batch in batches:
            texts = [x or "" for x in batch.column(1).to_pylist()]
            tokens = count(texts)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([len(x.encode()) for x in texts], pa.int64()), pa.array(tokens, pa.int64()), pa.array([n > limit for n in tokens], pa.bool_())],
                names=["doc_id", "n_bytes", "n_tokens", "over_limit"],
            )

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(trimmed(run), SCHEMA)


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"))
