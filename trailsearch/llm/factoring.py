"""Substring dedup by relative Lempel-Ziv parsing over words.

Reference blocks (see `routing`) hold whole documents, and, across blocks, the passages that have a gram in common. In
each block, documents come in the order of their ids, and each is factored greedily against what smaller documents have
put into the block's index: seed by the index of 50-word windows, compare the words, extend as far as they agree, go on
behind the factor. Factors of at least a window's length are duplicate spans; windows that cross a factor's boundary are
looked up one by one, so no window is missed. Documents add their new windows to the index once they are done.

Null texts are empty; empty texts and texts shorter than a window lose nothing. A null doc_id neither supplies nor
loses words. Rows that repeat a doc_id count as one document's: they lose nothing to each other (where their texts
differ, a place that repeats a smaller document in one goes in all of them). Extra columns are ignored; an empty table
gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import routing
from . import textkit as K
from .common import table

WINDOW, GRAMS = 50, (25, 43, 50)
SCHEMA = "doc_id long, n_words long, n_removed long, kept_sha256 string"


def _units(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    data, offsets = K.joined(texts)
    starts, ends, first = K.words(data, offsets)
    return K.word_hashes(data, starts, ends), first


def _cutter(text: bytes):
    words = text.split()
    return lambda lo, hi: b" ".join(words[lo:hi]) if hi <= len(words) else b""


def factor(words: list[bytes], places: list[int], seeds: list[int], index: dict, window: int) -> tuple[list[tuple[int, int]], list[tuple[int, int]]]:
    """Greedy factors (start, length) of at least `window` words, and the windows (seed, start) that lie in none.

    places: starts of the windows that may be in the index, seeds: their hashes. index: seed -> [(words, start)].
    """
    out, fresh, free = [], [], 0
    for i, seed in zip(places, seeds, strict=True):
        if i < free:
            continue
        own = words[i : i + window]
        hit = next(((ref, at) for ref, at in index.get(seed, ()) if ref[at : at + window] == own), None)
        if hit is None:
            fresh.append((seed, i))
            continue
        ref, at = hit
        n, most = window, min(len(words) - i, len(ref) - at)
        while n + 32 <= most and words[i + n : i + n + 32] == ref[at + n : at + n + 32]:
            n += 32
        while n < most and words[i + n] == ref[at + n]:
            n += 1
        out.append((i, n))
        free = i + n - window + 1  # the next windows cross the factor's end: looked up one by one
    return out, fresh


def _kernel(parts, doc, lo, count, window: int = WINDOW) -> np.ndarray:
    data, offsets = K.joined(parts)
    starts, ends, first = K.words(data, offsets)
    h = K.prefix(K.word_hashes(data, starts, ends))
    part, place = routing._spread(count)
    begin = first[part] + place
    seeds = K.slices(h, begin, begin + window)
    order = np.argsort(seeds, kind="stable")
    new = np.flatnonzero(routing._firsts(seeds[order]))
    size = np.diff(np.append(new, len(seeds)))
    twice = np.zeros(len(seeds), bool)
    twice[order] = np.repeat(size > 1, size)  # others are neither repeats nor sources
    flags, at = np.zeros(len(seeds), bool), np.cumsum(count) - count
    index: dict[int, list] = {}
    waiting: list = []
    last = None
    for i in np.argsort(doc, kind="stable").tolist():
        mine = slice(at[i], at[i] + count[i])
        places = np.flatnonzero(twice[mine])
        if not len(places):
            continue
        if doc[i] != last:
            for words, fresh in waiting:
                for seed, k in fresh:
                    held = index.setdefault(seed, [])
                    if all(ref[x : x + window] != words[k : k + window] for ref, x in held):
                        held.append((words, k))
            waiting.clear()
            last = doc[i]
        words = parts[i].split()
        factors, fresh = factor(words, places.tolist(), seeds[mine][places].tolist(), index, window)
        for start, length in factors:
            flags[at[i] + start : at[i] + start + length - window + 1] = True
        waiting.append((words, fresh))
    return flags


KIND = routing.Kind(WINDOW, GRAMS, _units, _cutter, K.word_slices, _kernel, within=False)


def drop_repeats(docs: DataFrame) -> DataFrame:
    """The operator: documents (doc_id, text with the kept words joined by one blank, n_words, n_removed)."""

    def keep(ids, texts, runs, carried):
        n, out, text = [], [], []
        for t, r in zip(texts, runs, strict=True):
            w = t.split()
            gone = routing.removed(len(w), r, WINDOW) if len(r) else np.zeros(len(w), bool)
            n.append(len(w))
            out.append(int(gone.sum()))
            text.append(b" ".join([x for x, g in zip(w, gone.tolist(), strict=True) if not g]))
        return pa.RecordBatch.from_arrays([ids, pa.array(text, pa.binary()).cast(pa.string()), pa.array(n, pa.int64()), pa.array(out, pa.int64())], names=["doc_id", "text", "n_words", "n_removed"])

    return routing.applied(*routing.repeats(docs, KIND), keep, "doc_id long, text string, n_words long, n_removed long")


def op3_factor_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    def keep(ids, texts, runs, carried):
        n, out, digest = [], [], []
        for t, r in zip(texts, runs, strict=True):
            w = t.split()
            n.append(len(w))
            if len(r):
                gone = routing.removed(len(w), r, WINDOW)
                out.append(int(gone.sum()))
                w = [w[i] for i in np.flatnonzero(~gone).tolist()]
            else:
                out.append(0)
            digest.append(hashlib.sha256(b" ".join(w)).hexdigest())
        return pa.RecordBatch.from_arrays([ids, pa.array(n, pa.int64()), pa.array(out, pa.int64()), pa.array(digest)], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return routing.applied(*routing.repeats(table(spark, sf_dir, "documents"), KIND), keep, SCHEMA)


OP3_SQL = r"""
WITH w AS (
  SELECT doc_id, CASE WHEN text IS NULL THEN []::VARCHAR[] ELSE regexp_extract_all(text, '[^\x20\x09-\x0D]+') END AS ws FROM documents),
win AS (
  SELECT doc_id, i, array_to_string(ws[i:i+49], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 48)) AS i FROM w WHERE len(ws) >= 50)),
least AS (SELECT g, min(doc_id) AS d FROM win GROUP BY g HAVING count(DISTINCT doc_id) > 1),
hit AS (SELECT doc_id, i FROM win JOIN least USING (g) WHERE d < doc_id),
gone AS (SELECT DISTINCT doc_id, i + k AS p FROM hit, (SELECT unnest(range(50)) AS k)),
per AS (SELECT doc_id, list(p) AS ps FROM gone GROUP BY doc_id),
kept AS (SELECT doc_id, len(ws) AS n_words, coalesce(len(ps), 0) AS n_removed,
  CASE WHEN ps IS NULL THEN array_to_string(ws, ' ') ELSE array_to_string(list_transform(list_filter(range(1, len(ws) + 1), lambda p: NOT list_contains(ps, p)), lambda p: ws[p]), ' ') END AS t
  FROM w LEFT JOIN per USING (doc_id))
SELECT doc_id, n_words::BIGINT AS n_words, n_removed::BIGINT AS n_removed, sha256(t) AS kept_sha256 FROM kept
"""
