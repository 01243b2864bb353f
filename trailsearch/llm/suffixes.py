"""Suffix-array dedup: two-stage suffix sorting in blocks, then adjacent common prefixes.

A block (see `routing`) holds stretches of whole documents, and, across blocks, the passages that have a gram in common;
its suffixes are sorted in two stages. Directly sorted are only suffixes smaller than their successors (here to the
depth that a repeat needs); all others are induced by one scan over the 256 buckets of first bytes: when a bucket's
order is known, each of its suffixes puts its predecessor, if that is a larger one, at the next place of its own bucket.
Neighbours in the array with a common prefix of at least a window's length form classes of equal windows; all but the
earliest of a class repeat.

Null texts are empty; texts shorter than a window lose nothing. A null doc_id neither supplies nor loses bytes. Rows
that repeat a doc_id count as one document's: equal places are not earlier than each other (where their texts differ, a
place that is a repeat in one goes in all of them). Extra columns are ignored; an empty table gives an empty result.
Removal may cut a character; the text form drops such fragments.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import LongType, StringType, StructType

from . import routing
from . import textkit as K
from .common import table

WINDOW, GRAMS = 100, (36, 88, 100)
SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def _units(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    first = np.zeros(len(texts) + 1, np.int64)
    np.cumsum([len(t) for t in texts], out=first[1:])
    return K.byte_units(np.frombuffer(b"".join(texts), np.uint8)), first


def _cutter(text: bytes):
    return lambda lo, hi: text[lo:hi] if hi <= len(text) else b""


def _sliced(text: bytes, limit: int, overlap: int):
    for lo in range(0, max(1, len(text) - overlap), limit):
        yield lo, text[lo : lo + limit + overlap]


def runs_ahead(t: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each place how many equal bytes begin there, and whether its suffix is smaller than the one after it (the
    last one is larger than the empty one)."""
    n = len(t)
    up = np.zeros(n, np.int8)
    up[:-1] = np.sign(t[1:].astype(np.int16) - t[:-1])
    decided = np.where(up != 0, np.arange(n), n)
    nearest = np.minimum.accumulate(decided[::-1])[::-1]
    return np.minimum(nearest + 1, n) - np.arange(n), (nearest < n) & (up[np.minimum(nearest, n - 1)] > 0)


def suffix_array(t: np.ndarray, depth: int) -> np.ndarray:
    """Starts of all suffixes, ordered by their first `depth` bytes (at least)."""
    n = len(t)
    if not n:
        return np.zeros(0, np.int64)
    ahead, small = runs_ahead(t)
    padded = np.concatenate((t, np.zeros(depth, np.uint8)))
    direct = np.flatnonzero(small)
    direct = direct[np.argsort(t[direct], kind="stable")]
    edge = np.searchsorted(t[direct], np.arange(257))
    every = np.lib.stride_tricks.sliding_window_view(padded, depth)
    for c in np.flatnonzero(np.diff(edge) > 1).tolist():  # bucket by bucket, so that few keys are held at once
        own = direct[edge[c] : edge[c + 1]]
        # a longer suffix sorts behind its own padding: zero bytes at the very end compare as equal, which is harmless
        direct[edge[c] : edge[c + 1]] = own[np.argsort(np.ascontiguousarray(every[own]).view(f"S{depth}").ravel(), kind="stable")]
    alike = np.flatnonzero(~small & (ahead > depth))  # larger ones that begin with `depth` equal bytes: any order will do
    alike = alike[np.argsort(t[alike], kind="stable")]
    alike_edge = np.searchsorted(t[alike], np.arange(257))
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
    waiting[t[-1]].append(np.array([n - 1]))
    order: list[np.ndarray] = []
    for c in range(256):
        larger = waiting[c]
        run = np.concatenate(larger) if larger else np.zeros(0, np.int64)
        whole = [run]
        for _ in range(depth - 1):  # predecessors with the same byte follow in the same bucket
            if not len(run):
                break
            before = run[run > 0] - 1
            run = before[(t[before] == c) & ~small[before]]
            whole.append(run)
        bucket = np.concatenate((*whole, alike[alike_edge[c] : alike_edge[c + 1]], direct[edge[c] : edge[c + 1]]))
        if not len(bucket):
            continue
        order.append(bucket)
        before = bucket[bucket > 0] - 1
        first = t[before]
        pick = (first > c) & ~small[before]
        before, first = before[pick], first[pick]
        by = np.argsort(first, kind="stable")
        before, first = before[by], first[by]
        cuts = np.flatnonzero(np.diff(first)) + 1
        for group in np.split(before, cuts) if len(before) else []:
            waiting[t[group[0]]].append(group)
    return np.concatenate(order)


def common_prefix_at_least(t: np.ndarray, sa: np.ndarray, depth: int) -> np.ndarray:
    """Whether each suffix of the array shares `depth` bytes with the one before it."""
    out = np.zeros(len(sa), bool)
    if len(sa) < 2:
        return out
    padded = np.concatenate((t, np.zeros(depth + 8, np.uint8)))
    key = np.lib.stride_tricks.as_strided(padded, (len(t) + depth, 8), (1, 1))
    key = np.ascontiguousarray(key).view(np.uint64).ravel()
    at = np.flatnonzero(np.maximum(sa[1:], sa[:-1]) + depth <= len(t)) + 1
    for step in (*range(0, depth - 8, 8), depth - 8):
        at = at[key[sa[at] + step] == key[sa[at - 1] + step]]
    out[at] = True
    return out


def _kernel(parts, doc, lo, count, window: int = WINDOW) -> np.ndarray:
    t = np.frombuffer(b"".join(parts), np.uint8)
    begin = np.zeros(len(parts), np.int64)
    np.cumsum([len(p) for p in parts[:-1]], out=begin[1:])
    part, place = routing._spread(count)
    places, start, owner = begin[part] + place, lo[part] + place, doc[part]
    by = np.lexsort((start, owner))
    rank = np.full(len(t), -1, np.int64)  # order of the windows by (document, start)
    rank[places[by]] = np.cumsum(routing._firsts(owner[by], start[by]))
    sa = suffix_array(t, window)
    classes = np.cumsum(~common_prefix_at_least(t, sa, window)) - 1
    valid = rank[sa] >= 0
    sa, classes = sa[valid], classes[valid]
    out = np.zeros(len(t), bool)
    if len(sa):
        first = np.flatnonzero(routing._firsts(classes))
        least = np.repeat(np.minimum.reduceat(rank[sa], first), np.diff(np.append(first, len(sa))))
        out[sa[rank[sa] > least]] = True
    return out[places]


KIND = routing.Kind(WINDOW, GRAMS, _units, _cutter, _sliced, _kernel, within=True)


def _kept(text: bytes, runs: np.ndarray) -> tuple[bytes, int, int]:
    if not len(runs):
        return text, 0, 0
    gone = routing.removed(len(text), runs, WINDOW)
    spans = int(gone[0]) + int(np.count_nonzero(gone[1:] & ~gone[:-1]))
    return np.frombuffer(text, np.uint8)[~gone].tobytes(), int(gone.sum()), spans


def drop_repeats(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """The operator: (doc_id, text without repeated bytes, n_removed, columns to keep); fragments of characters go."""

    def cut(ids, texts, runs, carried):
        got = [_kept(t, r) for t, r in zip(texts, runs, strict=True)]
        return pa.RecordBatch.from_arrays([ids, pa.array([b.decode("utf-8", "ignore") for b, _, _ in got], pa.string()), pa.array([n for _, n, _ in got], pa.int64()), *[carried.field(i) for i in range(len(keep))]], names=["doc_id", "text", "n_removed", *keep])

    schema = StructType().add("doc_id", LongType()).add("text", StringType()).add("n_removed", LongType())
    for c in keep:
        schema.add(c, docs.schema[c].dataType)
    return routing.applied(*routing.repeats(docs, KIND, keep), cut, schema)


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    def keep(ids, texts, runs, carried):
        got = [_kept(t, r) for t, r in zip(texts, runs, strict=True)]
        return pa.RecordBatch.from_arrays(
            [ids, pa.array([len(t) for t in texts], pa.int64()), pa.array([n for _, n, _ in got], pa.int64()), pa.array([s for _, _, s in got], pa.int64()), pa.array([hashlib.sha256(b).hexdigest() for b, _, _ in got])],
            names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"],
        )

    return routing.applied(*routing.repeats(table(spark, sf_dir, "documents"), KIND), keep, SCHEMA)


#: Windows as hexadecimal digits of their bytes, two a byte.
OP10_SQL = r"""
WITH h AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents),
win AS (SELECT doc_id, i, md5_number(substr(x, 2 * i + 1, 200)) AS g FROM (SELECT doc_id, x, unnest(range(0, length(x) // 2 - 99)) AS i FROM h WHERE length(x) >= 200)),
least AS (SELECT g, min((doc_id, i)) AS f FROM win GROUP BY g HAVING count(*) > 1),
hit AS (SELECT doc_id, i FROM win JOIN least USING (g) WHERE (doc_id, i) > f),
mark AS (SELECT doc_id, i, CASE WHEN i <= lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 100 THEN 0 ELSE 1 END AS new FROM hit),
run AS (SELECT doc_id, min(i) AS a, max(i) + 100 AS b FROM (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS k FROM mark) GROUP BY doc_id, k),
edge AS (SELECT doc_id, coalesce(lag(b) OVER w, 0) AS lo, a AS hi FROM run WINDOW w AS (PARTITION BY doc_id ORDER BY a) UNION ALL SELECT doc_id, max(b), 1000000000000 FROM run GROUP BY doc_id),
kept AS (SELECT doc_id, string_agg(substr(x, 2 * lo + 1, 2 * (least(hi, length(x) // 2) - lo)), '' ORDER BY lo) AS k FROM edge JOIN h USING (doc_id) GROUP BY doc_id),
gone AS (SELECT doc_id, sum(b - a)::BIGINT AS n, count(*) AS s FROM run GROUP BY doc_id)
SELECT h.doc_id, (length(x) // 2)::BIGINT AS n_bytes, coalesce(n, 0)::BIGINT AS n_removed, coalesce(s, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(k, x))) AS kept_sha256
FROM h LEFT JOIN kept USING (doc_id) LEFT JOIN gone USING (doc_id)
"""
