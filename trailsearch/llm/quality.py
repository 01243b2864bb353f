"""Quality classifier: ordinal cumulative-link regression on graded ratings.

One weight vector over hashed text, shared by all grades, gives a document's score s; ordered thresholds turn it into
P(grade <= k) = sigmoid(t_k - s). From these come the expected grade and the probability of the top grade, by which
documents are selected.

Grades from `labels`: 0 toxic, 1 not toxic but of low quality, 2 neither. Features: words (lower case) and runs of
punctuation that occur, hashed to buckets, and a few shares of characters. The fit uses a bounded sample of labelled
rows (`SAMPLE`, those of least hash of doc_id); scoring covers every whole text and needs no shuffle.

Null texts are empty and score like an empty text. Labels that are null, of unknown documents or missing are not
learned from; several labels of a document count as the lowest. Without labelled rows all weights are 0 and every
grade is as likely as any. Repeated rows are scored each; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit as K
from .common import table, trimmed

SAMPLE, BUCKETS, GRADES = 16_000, 1 << 16, 3
SCHEMA = "doc_id long, expected_grade double, p_not_toxic double, tail_prob double, selected boolean"
DENSE = 5
_bytes = np.arange(256, dtype=np.uint8)
_alnum = np.array([chr(b).isalnum() if b < 128 else True for b in range(256)])
_space = np.array([b <= 32 for b in range(256)])
_lower = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], np.uint8)


def features(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document number, bucket) of all distinct features in order of documents, and dense shares per document."""
    rows, buckets, dense = [], [], np.zeros((len(texts), DENSE))
    for a, b in K.chunks(texts):
        data, offsets = K.joined(texts[a:b])
        low = _lower[data]
        found = []
        for blank in (~_alnum, _alnum | _space):
            starts, ends, first = K.words(low, offsets, blank)
            h = K.word_hashes(low, starts, ends)
            doc = np.searchsorted(first, np.arange(len(h)), side="right") - 1
            found.append(doc.astype(np.int64) * BUCKETS + (h >> np.uint64(48)).astype(np.int64) % BUCKETS)
        x = np.unique(np.concatenate(found))
        rows.append(x // BUCKETS + a)
        buckets.append(x % BUCKETS)
        sizes = np.maximum(np.diff(offsets) - 1, 1)
        upper = (data >= 65) & (data <= 90)
        for j, mark in enumerate((upper, ~_alnum[data] & ~_space[data], (data >= 48) & (data <= 57))):
            total = np.concatenate(([0], np.cumsum(mark)))
            dense[a:b, j] = np.minimum(1, (total[offsets[1:]] - total[offsets[:-1]]) / sizes) * 4
        per = np.bincount(x // BUCKETS, minlength=b - a)
        words = np.searchsorted(K.words(low, offsets, ~_alnum)[0], offsets)
        dense[a:b, 3] = per / np.maximum(1, np.diff(words)).clip(1)
        dense[a:b, 4] = np.log1p(np.diff(words)) / 10
    dense[:, 3] = np.minimum(dense[:, 3], 2)
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *rows]), np.concatenate([none, *buckets]), dense


class OrdinalModel:
    """Weights of buckets and shares, and thresholds in ascending order."""

    def __init__(self, weights: np.ndarray, shares: np.ndarray, thresholds: np.ndarray):
        self.weights, self.shares, self.thresholds = weights, shares, thresholds

    def tails(self, rows: np.ndarray, buckets: np.ndarray, dense: np.ndarray) -> np.ndarray:
        """P(grade > k) for k = 0 .. grades - 2."""
        s = np.bincount(rows, weights=self.weights[buckets], minlength=len(dense)) + dense @ self.shares
        return 1 / (1 + np.exp(np.clip(self.thresholds[None, :] - s[:, None], -60, 60)))


def telling(rows: np.ndarray, buckets: np.ndarray, grade: np.ndarray, least: float = 4.0) -> np.ndarray:
    """Marks buckets whose presence goes with a grade beyond chance, for some threshold: others only carry noise."""
    n, df = len(grade), np.bincount(buckets, minlength=BUCKETS)
    spread = np.sqrt(np.maximum(df * (1 - df / n), 1e-9))
    out = np.zeros(BUCKETS, bool)
    for k in range(GRADES - 1):
        above = (grade > k).astype(float)
        centred = above - above.mean()
        z = np.bincount(buckets, weights=centred[rows], minlength=BUCKETS) / (spread * max(1e-9, float(above.std())))
        out |= (np.abs(z) >= least) & (df >= 3)
    return out


def fit(rows: np.ndarray, buckets: np.ndarray, dense: np.ndarray, grade: np.ndarray, steps: int = 1000, sparsity: float = 3e-4, rate: float = 0.1) -> OrdinalModel:
    """Proximal gradient steps with per-weight rates on the mean log-likelihood; an absolute-value penalty on weights.

    Thresholds stay ordered: the first is free, gaps are exponentials.
    """
    n, w, v = len(grade), np.zeros(BUCKETS), np.zeros(DENSE)
    t = np.array([-1.0] + [np.log(2.0)] * (GRADES - 2))
    if not n:
        return OrdinalModel(w, v, np.log(np.arange(1, GRADES) / (GRADES - np.arange(1, GRADES))))
    known = telling(rows, buckets, grade)
    rows, buckets = rows[known[buckets]], buckets[known[buckets]]
    gw, gv, gt = np.full(BUCKETS, 1e-8), np.full(DENSE, 1e-8), np.full(GRADES - 1, 1e-8)
    for _ in range(steps):
        cut = np.concatenate(([t[0]], t[0] + np.cumsum(np.exp(t[1:]))))
        s = np.bincount(rows, weights=w[buckets], minlength=n) + dense @ v
        p = 1 / (1 + np.exp(np.clip(s[:, None] - np.concatenate(([-50], cut, [50]))[None, :], -60, 60)))  # P(grade < k)
        lo, hi = p[np.arange(n), grade], p[np.arange(n), grade + 1]
        d = 1 / n / np.maximum(hi - lo, 1e-9)
        ds = d * (hi * (1 - hi) - lo * (1 - lo))  # derivative of the negative log-likelihood by the score
        dcut = np.zeros(GRADES + 1)
        np.add.at(dcut, grade + 1, -d * hi * (1 - hi))
        np.add.at(dcut, grade, d * lo * (1 - lo))
        dcut = dcut[1:-1]
        dt = np.array([dcut.sum(), *(dcut[k:].sum() * np.exp(t[k]) for k in range(1, GRADES - 1))])
        g = np.bincount(buckets, weights=ds[rows], minlength=BUCKETS)
        h = dense.T @ ds
        for x, grad, past in ((w, g, gw), (v, h, gv), (t, dt, gt)):
            past += grad * grad
            x -= rate * grad / np.sqrt(past)
        w[:] = np.sign(w) * np.maximum(0, np.abs(w) - rate * sparsity / np.sqrt(gw))
    return OrdinalModel(w, v, np.concatenate(([t[0]], t[0] + np.cumsum(np.exp(t[1:])))))


def graded(labels: DataFrame) -> DataFrame:
    """(doc_id, grade) of documents with a usable label."""
    grade = F.when(F.col("toxic") == 1, 0).when(F.col("quality").isNotNull() & F.col("toxic").isNotNull(), F.when(F.col("quality") == 1, 2).otherwise(1))
    return labels.select(F.col("doc_id").cast("long").alias("doc_id"), grade.alias("grade")).where("doc_id IS NOT NULL AND grade IS NOT NULL").groupBy("doc_id").agg(F.min("grade").alias("grade"))


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> OrdinalModel:
    """Fits on at most `sample` labelled documents; their features, not their texts, come to the driver."""
    picked = graded(labels).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)  # bounded, so it may be broadcast

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = K.utf8(batch.column(1))
            rows, buckets, dense = features(texts)
            at = np.concatenate(([0], np.cumsum(np.bincount(rows, minlength=len(texts)))))
            lists = pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(buckets.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column(0), lists, pa.array(dense.tolist(), pa.list_(pa.float64()))], names=["grade", "buckets", "dense"])

    known = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(picked), "doc_id").select("grade", "text")
    got = known.mapInArrow(trimmed(run), "grade int, buckets array<int>, dense array<double>").toArrow()
    grade = got.column("grade").to_numpy().astype(np.int64)
    sizes = np.array([len(x) for x in got.column("buckets")], np.int64) if len(grade) else np.zeros(0, np.int64)
    buckets = got.column("buckets").combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(np.int64) if len(grade) else np.zeros(0, np.int64)
    dense = np.array(got.column("dense").to_pylist()).reshape(len(grade), DENSE)
    return fit(np.repeat(np.arange(len(grade)), sizes), buckets, dense, grade)


def score(docs: DataFrame, model: OrdinalModel, least: float = 0.5) -> DataFrame:
    """doc_id, expected grade, P(not toxic), P(top grade), and whether the last is at least `least`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            tails = model.tails(*features(K.utf8(batch.column(1))))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(tails.sum(1)), pa.array(tails[:, 0]), pa.array(tails[:, -1]), pa.array(tails[:, -1] >= least)], names=["doc_id", "expected_grade", "p_not_toxic", "tail_prob", "selected"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(trimmed(run), SCHEMA)


def op1_ordinal_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, train(docs, table(spark, sf_dir, "labels")))
