"""Benchmark decontamination by latent semantic retrieval.

1. One pass over all passages gives the document frequencies of hashed words and, for a fixed random matrix W, the
   product C'C W with the passages' counts C: the range of a randomised decomposition, summed over all tasks.
2. On the driver (matrices of fixed size) the single-pass Nystroem form of C'C, weighted by inverse document
   frequency, gives singular vectors and values of the TF-IDF passages.
3. A second pass folds overlapping passages of three lengths into the latent space (scaled by the singular values,
   so that frequent words do not drown the rest) and takes those near a benchmark item by cosine as candidates. As
   a short item can share its passage with many foreign words, passages around enough of an item's rarest words are
   candidates too, whatever their cosine: so all passages of the grid that pass the checks are found.
4. Candidates are checked: shared weight of rare words, longest common subsequence of words with the item, and presence of the item's answer, which
   is its rarest words (the tables give no separate answers).

Items longer than a passage are looked for in parts. The benchmark is taken in blocks of bounded size. Null and empty
texts match nothing; items without a word are skipped; null ids of documents are left out; repeated rows give one row
per (doc_id, item_id); extra columns are ignored; an empty table on either side gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit as K
from .common import table, trimmed

TERMS, RANK = 4096, 64
BLOCK, LENGTHS, PASSAGE = 8, (16, 32, 64), 32
COSINE, COMMON, ANSWER = 0.42, 0.6, 0.5
ANSWER_WORDS = 6
#: Share of an item's inverse-frequency weight that a candidate by cosine must hold before it is aligned with the item.
MASS = 0.3
#: Items that are held at once; a larger benchmark is worked through in blocks of about this many.
ITEMS = 10_000
_blank = np.array([not (chr(b).isalnum() if b < 128 else True) for b in range(256)])
_lower = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], np.uint8)


def word_ids(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the lower-case words of all texts in a row, and the number of each text's first word."""
    data, offsets = K.joined(texts)
    low = _lower[data]
    after = np.concatenate(([False], data[:-1] == 0xC3))
    low = np.where(after & (data >= 0x80) & (data <= 0x9E) & (data != 0x97), data + np.uint8(32), low).astype(np.uint8)
    starts, ends, first = K.words(low, offsets, _blank)
    return K.word_hashes(low, starts, ends), first


def terms(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(40)).astype(np.int64) % TERMS


def random_matrix() -> np.ndarray:
    return np.random.Generator(np.random.PCG64(8)).standard_normal((TERMS, RANK)).astype(np.float32)


def blocks(first: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Starts of runs of `size` words that no text shares, and each run's text."""
    sizes = np.diff(first)
    n = -(-sizes // size)
    text = np.repeat(np.arange(len(sizes)), n)
    place = np.arange(len(text)) - np.repeat(np.cumsum(n) - n, n)
    return first[text] + place * size, text


def corpus_range(docs: DataFrame) -> tuple[int, np.ndarray, np.ndarray]:
    """Number of passages, document frequency of each term, and C'C W, over all documents."""
    columns = ", ".join(f"y{j} double" for j in range(RANK))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, total, df, n = np.ascontiguousarray(random_matrix().T), np.zeros((RANK, TERMS)), np.zeros(TERMS, np.int64), 0
        for batch in batches:
            texts = K.utf8(batch.column(0))
            for a, b in K.chunks(texts, 1 << 19):
                h, first = word_ids(texts[a:b])
                if not len(h):
                    continue
                t = terms(h)
                start, _ = blocks(first, PASSAGE)
                n += len(start)
                passage = np.repeat(np.arange(len(start)), np.diff(np.concatenate((start, [len(t)]))))
                order = np.argsort(t.astype(np.uint16), kind="stable")
                by_term, of = t[order], passage[order]
                new = np.flatnonzero(np.concatenate(([True], by_term[1:] != by_term[:-1])))
                held = by_term[new]
                for j in range(RANK):  # one axis at a time: the gathered numbers stay in the cache
                    y = np.add.reduceat(w[j][t], start)
                    total[j, held] += np.add.reduceat(y[of], new)
                t, passage = by_term, of
                fresh = np.concatenate(([True], (t[1:] != t[:-1]) | (passage[1:] != passage[:-1])))
                df += np.bincount(t[fresh], minlength=TERMS)
        if n:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(-1, TERMS)), pa.array(np.concatenate(([n], df))), *[pa.array(np.concatenate(([0.0], total[j]))) for j in range(RANK)]], names=["term", "df", *(f"y{j}" for j in range(RANK))])

    sums = docs.select(F.col("text").cast("string")).mapInArrow(trimmed(run), f"term long, df long, {columns}").groupBy("term").agg(*[F.sum(c).alias(c) for c in ("df", *(f"y{j}" for j in range(RANK)))])
    got = sums.toArrow()  # TERMS + 1 rows at most
    at = got.column("term").to_numpy()
    df, y = np.zeros(TERMS + 1, np.int64), np.zeros((TERMS + 1, RANK))
    if len(at):
        df[at + 1] = got.column("df").to_numpy()
        for j in range(RANK):
            y[at + 1, j] = got.column(f"y{j}").to_numpy()
    return int(df[0]), df[1:], y[1:]


def latent_space(n: int, df: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """idf of each term and the matrix that folds term counts into the latent space, each axis at unit variance."""
    idf = np.log((n + 1) / (df + 1.0)) + 0.1
    w = random_matrix().astype(np.float64)
    inner = w.T @ y
    inner = (inner + inner.T) / 2
    values, vectors = np.linalg.eigh(inner)
    keep = values > max(1e-9, 1e-10 * values.max(initial=0))
    if not keep.any():
        return idf, np.linalg.qr(w)[0] * idf[:, None]
    half = (idf[:, None] * y) @ (vectors[:, keep] / np.sqrt(values[keep]))
    u, s, _ = np.linalg.svd(half, full_matrices=False)
    return idf, (idf[:, None] * u / np.maximum(s, 1e-9 * s[0])).astype(np.float32)


def common_subsequence(a: list[int], positions: dict[int, int], n: int) -> int:
    """Length of the longest common subsequence; positions: word -> bits of its places in the other side of length n."""
    full = (1 << n) - 1
    v = full
    for x in a:
        hit = positions.get(x)
        if hit:
            u = v & hit
            v = (v + u | v - u) & full
    return n - v.bit_count()


class Items:
    """Benchmark items with their parts' directions, by passage length, and what the checks need."""

    def __init__(self, ids: list[int], texts: list[bytes], idf: np.ndarray, fold: np.ndarray):
        h, first = word_ids(texts)
        self.ids, self.words, self.bits, self.answer = [], [], [], []
        parts: dict[int, list] = {n: [] for n in LENGTHS}
        for i, (a, b) in enumerate(zip(first[:-1], first[1:], strict=True)):
            if a == b:
                continue
            k, words = len(self.ids), h[a:b].tolist()
            self.ids.append(ids[i])
            self.words.append(words)
            bits: dict[int, int] = {}
            for j, x in enumerate(words):
                bits[x] = bits.get(x, 0) | 1 << j
            self.bits.append(bits)
            rare = sorted(bits, key=lambda x: (-idf[int(terms(np.array([x], np.uint64))[0])], x))
            self.answer.append(set(rare[:ANSWER_WORDS]))
            for lo in range(0, len(words), LENGTHS[-1]):
                t = terms(h[a + lo : min(b, a + lo + LENGTHS[-1])])
                z, own = fold[t].sum(0), np.unique(t)
                parts[next(n for n in LENGTHS if n >= len(t))].append((k, z / max(1e-12, float(np.linalg.norm(z))), own, idf[own] / idf[own].sum()))
        self.parts = {}
        for n, x in parts.items():
            if x:  # terms as part * TERMS + term, in order, with their share of the part's weight
                key = np.concatenate([i * TERMS + own for i, (_, _, own, _) in enumerate(x)])
                self.parts[n] = np.array([k for k, *_ in x]), np.array([z for _, z, *_ in x], np.float32).T, (key, np.concatenate([share for *_, share in x]).astype(np.float32))
        pairs = sorted((x, k) for k, held in enumerate(self.answer) for x in held)
        self.rare, self.rare_first = np.unique(np.array([x for x, _ in pairs], np.uint64), return_index=True)
        self.rare_first, self.rare_item = np.append(self.rare_first, len(pairs)), np.array([k for _, k in pairs], np.int64)

    def check(self, k: int, region: list[int], answer: float = 0.0) -> tuple[float, float]:
        """Shares of the item's words in the common subsequence (0 without enough of the answer) and of its answer in
        the region."""
        told = len(self.answer[k].intersection(region)) / len(self.answer[k])
        return common_subsequence(region, self.bits[k], len(self.words[k])) / len(self.words[k]) if told >= answer else 0.0, told


def around_rare_words(h: np.ndarray, first: np.ndarray, items: Items, answer: float) -> tuple[np.ndarray, ...]:
    """(text, item, passage length, first word in the text) of all passages that, with what is checked around them, may
    hold the share `answer` of an item's rarest words."""
    at = np.searchsorted(items.rare, h)
    hit = np.flatnonzero(items.rare[np.minimum(at, len(items.rare) - 1)] == h)
    lo, n = items.rare_first[at[hit]], np.diff(items.rare_first)[at[hit]]
    item = items.rare_item[np.repeat(lo, n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)]
    place = np.repeat(hit, n)
    order = np.lexsort((place, item))
    item, place = item[order], place[order]
    text = np.searchsorted(first, place, side="right") - 1
    size = np.array([len(w) for w in items.words])
    need = np.array([next((c for c in range(1, len(a)) if c / len(a) >= answer), len(a)) for a in items.answer])
    length = np.array(LENGTHS)[np.minimum(np.searchsorted(LENGTHS, size), len(LENGTHS) - 1)]
    last = np.arange(len(item)) + need[item] - 1
    good = np.flatnonzero(last < len(item))
    last = last[good]
    near = (item[last] == item[good]) & (text[last] == text[good]) & (place[last] - place[good] < (length + size // 2 * 2)[item[good]])
    good, last = good[near], last[near]
    item, text = item[good], text[good]
    begin, half, n = first[text], (size // 2)[item], length[item]
    low = np.maximum(0, (place[last] - begin - n - half) // (n // 2) + 1)
    high = np.minimum((place[good] - begin + half) // (n // 2), (first[text + 1] - begin - 1) // (n // 2))
    many = np.maximum(0, high - low + 1)
    step = np.repeat(low, many) + np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
    text, item, step = np.unique(np.array([np.repeat(text, many), np.repeat(item, many), step]), axis=1)
    return text, item, length[item], step * (length[item] // 2)


def candidates(texts: list[bytes], items: Items, fold: np.ndarray, least: float, answer: float = ANSWER) -> tuple[np.ndarray, list]:
    """fold: one row per latent axis. All words, and (text, first word, end, item, cosine) of passages near an item."""
    h, first = word_ids(texts)
    if not len(h) or not items.ids:
        return h, []
    start, text = blocks(first, BLOCK)
    t, total = terms(h), np.zeros((len(fold), len(start) + 1))
    for j, axis in enumerate(fold):
        np.cumsum(np.add.reduceat(axis[t], start), out=total[j, 1:])
    edge = np.searchsorted(text, np.arange(len(texts) + 1))  # first block of each text
    place = np.arange(len(start)) - edge[text]
    found = []
    rare_text, rare_item, rare_length, rare_start = around_rare_words(h, first, items, answer)
    ends = np.concatenate((start, [len(h)]))
    for n, (item, direction, weight) in items.parts.items():
        lo = np.flatnonzero(place % (n // BLOCK // 2) == 0)
        hi = np.minimum(lo + n // BLOCK, edge[text[lo] + 1])
        z = (total[:, hi] - total[:, lo]).astype(np.float32)
        z /= np.maximum(np.linalg.norm(z, axis=0), 1e-12)
        of = np.flatnonzero(rare_length == n)
        near = edge[rare_text[of]] + rare_start[of] // BLOCK
        column = np.searchsorted(item, rare_item[of])  # an item's first part
        c = np.einsum("ij,ij->j", z[:, np.searchsorted(lo, near)], direction[:, column])
        found += zip(rare_text[of].tolist(), start[near].tolist(), ends[np.minimum(near + n // BLOCK, edge[rare_text[of] + 1])].tolist(), rare_item[of].tolist(), c.tolist(), strict=True)
        cosine = z.T @ direction
        row, column = np.nonzero(cosine >= least)
        for part in np.array_split(np.arange(len(row)), max(1, len(row) * n // 500_000)):  # bounded tables
            at = start[lo[row[part]], None] + np.arange(n)
            inside = at < ends[hi[row[part]], None]
            key = column[part][:, None] * TERMS + t[np.minimum(at, len(t) - 1)]
            place_ = np.minimum(np.searchsorted(weight[0], key), len(weight[0]) - 1)
            mass = np.where(inside & (weight[0][place_] == key), weight[1][place_], 0).sum(1)
            good = part[mass >= MASS]
            row_, column_ = row[good], column[good]
            found += zip(text[lo[row_]].tolist(), start[lo[row_]].tolist(), ends[hi[row_]].tolist(), item[column_].tolist(), cosine[row_, column_].tolist(), strict=True)
    once = {(t, a, b, k): c for t, a, b, k, c in found}
    return h, [(t, a, b, k, c, int(first[t]), int(first[t + 1])) for (t, a, b, k), c in once.items()]


def find_leaks(docs: DataFrame, benchmark: DataFrame, cosine: float = COSINE, common: float = COMMON, answer: float = ANSWER) -> DataFrame:
    """(doc_id, item_id, cosine, lcs_share, answer_share) of all documents that hold a benchmark item or a paraphrase."""
    n, df, y = corpus_range(docs)
    idf, fold = latent_space(n, df, y)
    axes = np.ascontiguousarray(fold.T, np.float32)
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("item_id IS NOT NULL AND text IS NOT NULL")
    rounds = max(1, -(-items.count() // ITEMS))
    schema = "doc_id long, item_id long, cosine double, lcs_share double, answer_share double"
    out = None
    for r in range(rounds):
        got = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(rounds)) == r).orderBy("item_id", "text").toArrow()
        held = Items(got.column(0).to_pylist(), K.utf8(got.column(1).combine_chunks()), idf, fold)

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids, texts, best = batch.column(0).to_pylist(), K.utf8(batch.column(1)), {}
                for a, b in K.chunks(texts, 1 << 19):
                    h, near = candidates(texts[a:b], held, axes, cosine, answer)
                    for t, lo, hi, k, c, begin, end in near:
                        size = len(held.words[k])
                        share, told = held.check(k, h[max(begin, lo - size // 2) : min(end, hi + size // 2)].tolist(), answer)
                        key = ids[a + t], held.ids[k]
                        if share >= common and told >= answer and (share, told, c) > best.get(key, ()):
                            best[key] = share, told, c
                rows = [(*key, c, share, told) for key, (share, told, c) in best.items()]
                yield pa.RecordBatch.from_arrays([pa.array(x, y) for x, y in zip(zip(*rows, strict=True) if rows else [[]] * 5, (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64()), strict=True)], names=["doc_id", "item_id", "cosine", "lcs_share", "answer_share"])

        part = docs.where("doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(trimmed(run), schema)
        out = part if out is None else out.unionByName(part)
    return out.groupBy("doc_id", "item_id").agg(*[F.max(c).alias(c) for c in ("cosine", "lcs_share", "answer_share")])


def op8_latent_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
