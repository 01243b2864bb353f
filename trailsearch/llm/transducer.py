"""BPE encoding and decoding with a minimal acyclic transducer as lexicon.

Frequent words (from counts over all documents, see `word_counts`) are compiled with their token ids into an automaton that shares
prefixes and suffixes; arcs carry the outputs, as increments whose sum along a word is the word's number in a packed
table of ids. The file goes to the executors by Spark's own file distribution and is memory-mapped, so that all
Python workers of a machine share its pages. Words that the automaton lacks are merged exactly.

Null texts count as empty (no tokens, the digest of the empty string), repeated rows give a row each, extra columns
are ignored, an empty table gives an empty result. Texts are never cut.
"""

from __future__ import annotations

import functools
import hashlib
import mmap
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterable, Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark import SparkFiles
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe
from .common import table, trimmed

#: Words of the lexicon: a fixed bound on its size (about 1 MB).
LEXICON_WORDS = 32_768
#: Words that a task's summary of frequent words keeps.
PARTIAL = 150_000
SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def compile_lexicon(words: Iterable[str], encode) -> bytes:
    """A minimal acyclic automaton of the words' bytes with ids as outputs.

    Words come in sorted order; a state is final once no later word can pass it, and is then replaced by an equal one
    (same finality, same arcs) if there is one.
    """
    entries = sorted({w.encode(): tuple(encode(w)) for w in words if w}.items())
    made: dict[tuple, int] = {}
    states: list[tuple] = []

    def close(node: list) -> int:
        key = (node[0], tuple(node[1]))
        if key not in made:
            made[key] = len(states)
            states.append(key)
        return made[key]

    path: list[list] = [[False, []]]
    labels: list[int] = []
    last = b""
    for word, _ in entries:
        keep = 0
        while keep < min(len(word), len(last)) and word[keep] == last[keep]:
            keep += 1
        while len(path) > keep + 1:
            done = close(path.pop())
            path[-1][1].append((labels.pop(), done))
        for b in word[keep:]:
            labels.append(b)
            path.append([False, []])
        path[-1][0] = True
        last = word
    while len(path) > 1:
        done = close(path.pop())
        path[-1][1].append((labels.pop(), done))
    root = close(path[0])
    below = [0] * len(states)
    for s, (final, arcs) in enumerate(states):
        below[s] = final + sum(below[t] for _, t in arcs)
    first, label, target, gain = [0], [], [], []
    for final, arcs in states:
        passed = int(final)
        for b, t in arcs:
            label.append(b)
            target.append(t)
            gain.append(passed)
            passed += below[t]
        first.append(len(label))
    at = np.zeros(len(entries) + 1, np.int32)
    np.cumsum([len(ids) for _, ids in entries], out=at[1:])
    parts = [np.array([f for f, _ in states], np.int32), np.array(first, np.int32), np.array(label, np.int32), np.array(target, np.int32), np.array(gain, np.int32), at, np.array([i for _, ids in entries for i in ids], np.int32)]
    return np.array([root, *map(len, parts)], np.int32).tobytes() + b"".join(p.tobytes() for p in parts)


class Lexicon:
    """Reads a compiled lexicon from a buffer (a memory map) in place."""

    def __init__(self, buffer):
        whole = memoryview(buffer).cast("i")
        self.root, *sizes = whole[:8].tolist()
        at, parts = 8, []
        for n in sizes:
            parts.append(whole[at : at + n])
            at += n
        self.final, self.first, self.label, self.target, self.gain, self.at, self.ids = parts
        self.n_states, self.n_words = sizes[0], sizes[5] - 1
        self.arcs = None

    @classmethod
    def open(cls, path: str) -> Lexicon:
        with open(path, "rb") as f:
            return cls(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ))

    def get(self, word: bytes) -> list[int] | None:
        """The word's ids, or None if the lexicon lacks it."""
        state, number, first, label = self.root, 0, self.first, self.label
        for b in word:
            hi = first[state + 1]
            k = bisect_left(label, b, first[state], hi)
            if k == hi or label[k] != b:
                return None
            state, number = self.target[k], number + self.gain[k]
        return self.ids[self.at[number] : self.at[number + 1]].tolist() if self.final[state] else None

    def numbers(self, words: list[bytes]) -> np.ndarray:
        """The numbers of many words, -1 for those it lacks: all walk the automaton together, letter by letter."""
        if self.arcs is None:
            first, label, target, gain, final = (np.frombuffer(x, np.int32) for x in (self.first, self.label, self.target, self.gain, self.final))
            self.arcs = np.repeat(np.arange(len(first) - 1), np.diff(first)) << 8 | label, target, gain, final
        arc, target, gain, final = self.arcs
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        data = np.frombuffer(b"".join(words), np.uint8).astype(np.int64)
        begin = np.cumsum(sizes) - sizes
        state, number = np.full(len(words), self.root, np.int64), np.zeros(len(words), np.int64)
        live, step = np.arange(len(words)), 0
        while len(live):
            ended = sizes[live] == step
            number[live[ended & (final[state[live]] == 0)]] = -1
            live = live[~ended]
            if not len(live):
                break
            key = state[live] << 8 | data[begin[live] + step]
            k = np.minimum(np.searchsorted(arc, key), len(arc) - 1)
            hit = arc[k] == key
            number[live[~hit]] = -1
            live, k = live[hit], k[hit]
            number[live] += gain[k]
            state[live] = target[k]
            step += 1
        return number


def word_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Pieces between blanks of all documents and lower bounds of their counts (word, n), by frequent-items summaries.

    A task keeps at most `PARTIAL` words; when there are more, as much is taken off every count as drops half of them,
    so each count is short by at most 2 / PARTIAL of the words that the task has read. It hands on its LEXICON_WORDS most
    frequent ones, so a word spread thinly over all tasks may be left out of the sum. Only which words are in the
    automaton depends on this, never an id: words that it lacks are merged exactly.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        for batch in batches:
            for text in batch.column(0).to_pylist():
                if text:
                    seen.update(text.split(" "))
                    if len(seen) > PARTIAL:
                        off = int(np.median(np.fromiter(seen.values(), np.int64, len(seen))))
                        seen = Counter({w: n - off for w, n in seen.items() if n > off})
        top = seen.most_common(LEXICON_WORDS)
        yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in top], pa.string()), pa.array([n for _, n in top], pa.int64())], names=["word", "n"])

    return docs.select(F.col(text_col).cast("string").alias("text")).mapInArrow(trimmed(run), "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))


def frequent_words(docs: DataFrame, k: int = LEXICON_WORDS) -> list[str]:
    """The most frequent pieces without inner blanks, at most k, each as it stands behind a blank.

    A histogram of the counts' logarithms gives the least count that at most k words reach, so no more than k rows come
    to the driver, whatever the number of partitions.
    """
    level = F.floor(F.log2("n") * 8).cast("long")
    counts = word_counts(docs).where((F.length("word") > 0) & ~F.col("word").rlike(r"\s") & (F.col("n") > 1)).withColumn("level", level).persist()
    try:
        total, least = 0, None
        for x, n in sorted(map(tuple, counts.groupBy("level").count().collect()), reverse=True):
            total += n
            if total > k:
                break
            least = x
        return [] if least is None else [" " + r["word"] for r in counts.where(F.col("level") >= least).select("word").collect()]
    finally:
        counts.unpersist()


def encoder(name: str, lexicon: Lexicon | None):
    """A function pieces -> ids in a row and ids per piece: the lexicon's words by the automaton, the rest merged."""
    model = bpe.vocabulary(name)

    def many(pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        raw = [p.encode() for p in pieces]
        number = lexicon.numbers(raw) if lexicon and lexicon.n_words else np.full(len(raw), -1)
        rest = np.flatnonzero(number < 0)
        words, per = bpe.pre_tokens_of([pieces[i] for i in rest.tolist()], model)
        ids, counts = model.merge_many([w.encode() for w in words])
        if per is not None:
            total, end = np.concatenate(([0], np.cumsum(counts))), np.cumsum(per)
            counts = total[end] - total[end - per]
        at = np.zeros(len(pieces), np.int64)  # where each piece's ids lie in both tables, one behind the other
        n = np.zeros(len(pieces), np.int64)
        n[rest], at[rest] = counts, np.cumsum(counts) - counts
        known = np.flatnonzero(number >= 0)
        if len(known):
            first, stored = np.frombuffer(lexicon.at, np.int32), np.frombuffer(lexicon.ids, np.int32)
            at[known] = len(ids) + first[number[known]]
            n[known] = first[number[known] + 1] - first[number[known]]
            ids = np.concatenate((ids, stored))
        place = np.repeat(at - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        return ids[place], n

    return model, many


def encode_many(texts: list[str], model: bpe.ByteBPE, many, memory: dict | None = None) -> list[list[int]]:
    def lists(pieces: list[str]) -> list[list[int]]:
        ids, n = many(pieces)
        ids, end = ids.tolist(), np.cumsum(n).tolist()
        return [ids[b - k : b] for b, k in zip(end, n.tolist(), strict=True)]

    return [[i for x in got for i in x] for got in bpe.each_text(texts, model, lists, lambda s: [model.special[s]], {} if memory is None else memory)]


def lexicon_file(spark: SparkSession, words: list[str], vocabulary: str) -> str:
    """Compiles a lexicon and hands it to all executors, those that join later too; returns its name there."""
    model = bpe.vocabulary(vocabulary)
    data = compile_lexicon(words, lambda w: [i for p in model.pre_tokens(w) for i in model.merge(p.encode())])
    name = f"lexicon-{hashlib.sha256(data).hexdigest()[:24]}.bin"
    path = Path(spark.sparkContext._temp_dir, name)
    if not path.exists():
        path.write_bytes(data)
        spark.sparkContext.addFile(str(path))
    return name


@functools.lru_cache(2)
def mapped(name: str) -> Lexicon:
    return Lexicon.open(SparkFiles.get(name))


def encode_documents(docs: DataFrame, vocabulary: str = bpe.VOCABULARY, words: list[str] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The operator: (doc_id, ids array<int>, decoded string) for each document; `words` default to the corpus's own."""
    name = lexicon_file(docs.sparkSession, frequent_words(docs.select(F.col(text_col).alias("text"))) if words is None else words, vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, many = encoder(vocabulary, mapped(name))
        memory: dict = {}
        for batch in batches:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            for a, b in bpe.groups(texts):
                ids = encode_many(texts[a:b], model, many, memory)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(ids, pa.list_(pa.int32())), pa.array(map(model.decode, ids), pa.string())], names=["doc_id", "ids", "decoded"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(trimmed(run), "doc_id long, ids array<int>, decoded string")


def digests(docs: DataFrame, vocabulary: str = bpe.VOCABULARY, words: list[str] | None = None) -> DataFrame:
    """Encodes and decodes; returns counts and digests only, which spares writing the ids. No shuffle of texts."""
    name = lexicon_file(docs.sparkSession, frequent_words(docs) if words is None else words, vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, many = encoder(vocabulary, mapped(name))
        digits = [str(i) for i in range(max(model.bytes_of) + 1)].__getitem__
        bytes_of = model.bytes_of.__getitem__

        def shown(pieces: list[str]) -> list[tuple[int, str, bytes]]:
            ids, n = many(pieces)
            ids, end, n = ids.tolist(), np.cumsum(n).tolist(), n.tolist()
            text, raw = list(map(digits, ids)), list(map(bytes_of, ids))
            return [(k, ",".join(text[e - k : e]), b"".join(raw[e - k : e])) for e, k in zip(end, n, strict=True)]

        memory: dict = {}
        for batch in batches:
            n, a, b = [], [], []
            for got in bpe.each_text([t or "" for t in batch.column(1).to_pylist()], model, shown, lambda s: (1, str(model.special[s]), s.encode()), memory):
                counts, ids, raw = zip(*got, strict=True) if got else ((), (), ())
                n.append(sum(counts))
                a.append(hashlib.sha256(",".join(ids).encode()).hexdigest())
                b.append(hashlib.sha256(b"".join(raw).decode("utf-8", "replace").encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(a), pa.array(b)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(trimmed(run), SCHEMA)


def op9_bpe_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
