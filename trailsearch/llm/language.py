"""Language ID by rank-order profiles.

A profile lists the most frequent letter n-grams by rank. A document's own profile is compared with each language's
by the out-of-place distance: the sum, over the document's n-grams, of how far the rank is from the language's, or
the most if the language lacks it. The nearest language wins (ties: the language whose name is smaller).

N-grams of 1 to 3 letters, lower case, words padded by one boundary on each side. A letter is its code point, so that all
scripts stay apart; up to three of them (21 bits each) make one number, and sorted runs of numbers count them: whole
texts at array speed.

Null texts and texts without a letter give `und` and score 0. Rows with a null or repeated doc_id are predicted like
any other (a null doc_id is never held out nor learned from). Languages are learned from all training rows. Extra
columns are ignored; without training rows everything is `und`; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import table, trimmed

RANKS, ORDERS = 300, 3
#: A document is rejected by the pipeline if even its nearest language leaves less than this of the distance's range.
#: Measured at sf0.1: documents of learned languages score 0.38 or more, random letters and other Latin-script languages
#: (from 100 letters on) 0.23 or less, other scripts 0.
LEAST_SCORE = 0.25
SCHEMA = "doc_id long, held_out boolean, lang_pred string, score double"
_BITS = 21
_EDGE = (1 << _BITS) - 1
_letters: list[np.ndarray] = []


def letters() -> np.ndarray:
    """Which code points are letters."""
    if not _letters:
        out = np.zeros(0x110000, bool)
        for a, b in ((0, 0xD800), (0xE000, 0x110000)):
            for m in regex.finditer(r"\p{L}+", "".join(map(chr, range(a, b)))):
                out[a + m.start() : a + m.end()] = True
        _letters.append(out)
    return _letters[0]


def grams(text: str, orders: int = ORDERS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-gram numbers of a text and their counts."""
    s = np.frombuffer(text.lower().encode("utf-32-le", "replace"), np.uint32)
    letter = letters()[s]
    keep = letter.copy()
    keep[1:] |= letter[:-1]  # one boundary behind each word
    s = np.where(letter, s, _EDGE)[keep].astype(np.int64)
    if not len(s):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    s = np.concatenate(([_EDGE], s, [_EDGE]))
    inner = s != _EDGE
    found, code = [s[inner]], s
    for n in range(2, orders + 1):
        code = code[:-1] << _BITS | s[n - 1 :]
        within = inner[:-1] | inner[1:] if n == 2 else np.ones(len(code), bool)
        for j in range(1, n - 1):  # no boundary inside
            within &= inner[j : j + len(code)]
        found.append(code[within])
    x = np.sort(np.concatenate(found))
    new = np.flatnonzero(np.concatenate(([True], x[1:] != x[:-1])))
    return x[new], np.diff(np.concatenate((new, [len(x)])))


def ranked(codes: np.ndarray, counts: np.ndarray, ranks: int = RANKS) -> np.ndarray:
    """The most frequent n-grams, by count, ties by number."""
    if len(codes) > 4 * ranks:
        least = np.partition(counts, len(counts) - ranks)[len(counts) - ranks]
        codes, counts = codes[counts >= least], counts[counts >= least]
    return codes[np.lexsort((codes, -counts))[:ranks]]


def held_out():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def learn(docs: DataFrame, ranks: int = RANKS, orders: int = ORDERS) -> dict[str, np.ndarray]:
    """Profiles from all training rows: counts per task, sums per (language, n-gram), the top of each language.

    What comes to the driver is `ranks` rows per language.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict = {}

        def rows():
            for lang, parts in sums.items():
                codes, counts = (np.concatenate(x) for x in zip(*parts, strict=True))
                order = np.argsort(codes, kind="stable")
                codes, counts = codes[order], counts[order]
                if len(codes):
                    new = np.flatnonzero(np.concatenate(([True], codes[1:] != codes[:-1])))
                    sums[lang] = [(codes[new], np.add.reduceat(counts, new))]

        size = 0
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                codes, counts = grams(text, orders)
                sums.setdefault(lang, []).append((codes, counts))
                size += len(codes)
                if size > 1 << 21:
                    rows()
                    size = 0
        rows()
        for lang, parts in sums.items():
            for codes, counts in parts:
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(codes), pa.string()), pa.array(codes), pa.array(counts)], names=["lang", "gram", "n"])

    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & ~held_out())
    sums = known.select("lang", "text").mapInArrow(trimmed(run), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))
    out: dict = {}
    for lang, gram, _ in sorted(map(tuple, sums.withColumn("rank", rank).where(F.col("rank") <= ranks).select("lang", "gram", "rank").collect()), key=lambda r: (r[0], r[2])):
        out.setdefault(lang, []).append(gram)
    return {lang: np.array(x, np.int64) for lang, x in out.items()}


class Profiles:
    """Ranks of all learned n-grams in all languages, for one pass over a document's profile."""

    def __init__(self, profiles: dict[str, np.ndarray], ranks: int = RANKS, orders: int = ORDERS):
        self.langs, self.ranks, self.orders = sorted(profiles), ranks, orders
        self.codes = np.unique(np.concatenate([*profiles.values(), np.zeros(0, np.int64)]))
        self.rank = np.full((len(self.codes) + 1, len(self.langs)), -1, np.int64)
        for j, lang in enumerate(self.langs):
            self.rank[np.searchsorted(self.codes, profiles[lang]), j] = np.arange(len(profiles[lang]))

    def predict(self, text: str | None) -> tuple[str, float]:
        own = ranked(*grams(text, self.orders), self.ranks) if text else np.zeros(0, np.int64)
        if not len(own) or not self.langs:
            return "und", 0.0
        at = np.minimum(np.searchsorted(self.codes, own), max(0, len(self.codes) - 1))
        at[self.codes[at] != own] = len(self.codes)
        rank = self.rank[at]
        place = np.arange(len(own))[:, None]
        away = np.where(rank < 0, self.ranks, np.abs(rank - place)).sum(0)
        best = int(np.argmin(away))
        return self.langs[best], float(1 - away[best] / (self.ranks * len(own)))


def predict(docs: DataFrame, profiles: dict[str, np.ndarray], ranks: int = RANKS, orders: int = ORDERS, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, held_out, lang_pred, score (and the columns to keep). Profiles are small: `ranks` numbers a language."""
    columns = [F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), *[F.col(c) for c in keep if c != "text"], F.col("text").cast("string").alias("text")]
    rows = docs.select(*columns)
    names = [c for c in rows.columns if c != "text"] + (["text"] if "text" in keep else [])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Profiles(profiles, ranks, orders)
        for batch in batches:
            got = [model.predict(t) for t in batch.column(batch.schema.get_field_index("text")).to_pylist()]
            yield pa.RecordBatch.from_arrays([*[batch.column(batch.schema.get_field_index(c)) for c in names], pa.array([x for x, _ in got], pa.string()), pa.array([s for _, s in got], pa.float64())], names=[*names, "lang_pred", "score"])

    from pyspark.sql.types import DoubleType, StringType, StructType

    schema = StructType([rows.schema[c] for c in names]).add("lang_pred", StringType()).add("score", DoubleType())
    return rows.mapInArrow(trimmed(run), schema)


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict(docs, learn(docs))
