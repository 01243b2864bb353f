"""Which stretches of many sequences can lie within a threshold, by the means of their parts. No Spark in here.

The mean distance of two stretches of one length is no less than the distance of their mean points, nor than the distances
of the mean points of their parts, weighted by the parts' lengths. Running sums give the mean of any part in one step.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from numpy.lib.stride_tricks import sliding_window_view

#: Parts that stretches are compared by after their halves.
PARTS = 8
#: Points of a stretch that are measured at once, and numbers in a table.
STEP, TABLE = 64, 1 << 17


@dataclass(frozen=True)
class Sums:
    """Sequences one behind the other. axes: a row per dimension; run: running sums of the axes; lo, hi: corners of each
    sequence; loose: sequences with numbers that are not finite, about which nothing is said; slack: what rounding may add
    to a distance of means."""

    axes: np.ndarray
    size: np.ndarray
    first: np.ndarray
    run: np.ndarray
    total: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    loose: np.ndarray
    slack: float


def sums(x: np.ndarray, size: np.ndarray) -> Sums:
    axes, first = np.ascontiguousarray(x.T), np.cumsum(size) - size
    loose = np.logical_or.reduceat(~np.isfinite(x).all(1), first)
    use = np.where(np.repeat(loose, size), 0.0, axes) if loose.any() else axes
    run = np.zeros((len(use), len(x) + 1))
    np.cumsum(use, axis=1, out=run[:, 1:])
    slack = 1e-9 + 64 * np.finfo(float).eps * float(np.abs(run).max())
    return Sums(axes, size, first, run, run[:, first + size] - run[:, first], np.minimum.reduceat(use, first, axis=1), np.maximum.reduceat(use, first, axis=1), loose, slack)


def near_sequences(q: Sums, i: int, s: Sums, since: int, limit: float) -> np.ndarray:
    """Numbers, from `since` on, of the sequences (none shorter than sequence i of q) of which some stretch as long as it
    may have its mean point within the limit: a stretch's sum is the whole's less that of the points left over, each of
    which lies between the corners."""
    k = int(q.size[i])
    if q.loose[i]:
        return np.arange(since, len(s.size))
    over, most = (s.size[since:] - k).astype(float), limit + q.slack + s.slack
    apart = np.zeros(len(over))
    for mean, total, lo, hi in zip((q.total[:, i] / k).tolist(), s.total[:, since:], s.lo[:, since:], s.hi[:, since:], strict=True):
        low, high = np.maximum((total - over * hi) / k, lo), np.minimum((total - over * lo) / k, hi)
        one = np.maximum(np.maximum(low - mean, mean - high), 0.0)
        apart += one * one
    return since + np.flatnonzero((apart <= most * most) | s.loose[since:])


def halves(s: Sums, k: int, base: int) -> np.ndarray:
    """Sums of both halves of all stretches of k points, from point `base` on."""
    upto, h = s.run.shape[1] - k, k // 2
    middle = s.run[:, base + h : upto + h]
    return np.stack((middle - s.run[:, base:upto], s.run[:, base + k : upto + k] - middle))


def near_places(q: Sums, i: int, s: Sums, which: np.ndarray, limit: float, half: np.ndarray, base: int) -> tuple[np.ndarray, np.ndarray]:
    """(sequence, place) of the stretches of the given sequences that may lie within the limit of sequence i of q, in order
    of places. A place is a number of a point. half: what `halves` gives."""
    k, begin = int(q.size[i]), int(q.first[i])
    room = s.size[which] - k + 1
    seq = np.repeat(which, room)
    places = np.arange(len(seq)) + np.repeat(s.first[which] - np.cumsum(room) + room, room)
    if q.loose[i]:
        return seq, places
    most, any_loose = (limit + q.slack + s.slack) * k, s.loose[which].any()

    def apart(sums: list[np.ndarray], a: int, z: int) -> np.ndarray:
        total = 0.0
        for one, mine in zip(sums, (q.run[:, begin + z] - q.run[:, begin + a]).tolist(), strict=True):
            one -= mine
            one *= one
            total = total + one
        return np.sqrt(total)

    def left(total: np.ndarray) -> np.ndarray:
        return np.flatnonzero(total <= most) if not any_loose else np.flatnonzero((total <= most) | s.loose[seq])

    at = places - base
    near = left(apart([x.take(at) for x in half[0]], 0, k // 2) + apart([x.take(at) for x in half[1]], k // 2, k))
    seq, places = seq[near], places[near]
    if k > 2 and len(seq):
        cuts = np.unique(np.arange(PARTS + 1) * k // PARTS).tolist()
        total, low = np.zeros(len(places)), [x.take(places) for x in s.run]
        for a, z in zip(cuts[:-1], cuts[1:], strict=True):
            high = [x.take(places + z) for x in s.run]
            total += apart([y - x for x, y in zip(low, high, strict=True)], a, z)
            low = high
        near = left(total)
        seq, places = seq[near], places[near]
    return seq, places


def least_means(q: Sums, i: int, s: Sums, places: np.ndarray, limit: float) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of the places whose stretch has a mean distance to sequence i of q within the limit, and that mean. Added up
    from point to point as `scan.least_means` does, many points at once; what passes the limit is given up between."""
    k, begin = int(q.size[i]), int(q.first[i])
    most, found = limit * k + 1e-12, []
    for at in range(0, len(places), max(1, TABLE // min(k, STEP))):
        left = np.arange(at, min(len(places), at + max(1, TABLE // min(k, STEP))))
        total = np.zeros(len(left))
        for a in range(0, k, STEP):
            n, apart = min(STEP, k - a), 0.0
            for x, y in zip(s.axes, q.axes, strict=True):
                one = sliding_window_view(x, n)[places[left] + a]
                one -= y[begin + a : begin + a + n]
                one *= one
                apart = apart + one
            np.sqrt(apart, out=apart)
            apart[:, 0] += total
            total = np.cumsum(apart, axis=1)[:, -1]
            keep = total <= most
            left, total = left[keep], total[keep]
        mean = total / k
        found.append((left[mean <= limit], mean[mean <= limit]))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.zeros(0, np.int64), np.zeros(0))
