"""Bounds and estimated intervals of many sequences at once. No Spark in here.

The boxes of a batch lie one behind the other; a query meets all of them in one table of gaps. What depends on where a
sequence begins and ends is done in tables of a row per sequence, padded to the most boxes, sequences of like size
together.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

from . import kernels as K

#: Numbers in one table.
TABLE = 1 << 19


@dataclass(frozen=True)
class Boxes:
    """Boxes of many sequences. first: each one's first box (one more at the end); begin: the position before its first
    point; total: points of the whole sequence; own: first and last box (excluded) that this part answers for."""

    n: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    first: np.ndarray
    begin: np.ndarray
    total: np.ndarray
    own: tuple[np.ndarray, np.ndarray]

    @property
    def size(self) -> int:
        return len(self.first) - 1

    def take(self, which: np.ndarray) -> Boxes:
        """The given sequences only."""
        size = np.diff(self.first)[which]
        first = np.concatenate(([0], np.cumsum(size)))
        at = np.arange(int(first[-1])) + np.repeat(self.first[which] - first[:-1], size)
        move = first[:-1] - self.first[which]
        return Boxes(self.n[at], self.lo[at], self.hi[at], first, self.begin[which], self.total[which], (self.own[0][which] + move, self.own[1][which] + move))

    def query(self, s: int) -> Query:
        """The boxes of one sequence, to be slid along a longer one."""
        at = slice(int(self.first[s]), int(self.first[s + 1]))
        return Query(self.n[at], self.lo[at], self.hi[at])


@dataclass(frozen=True)
class Query:
    """The boxes of one query, and, if it has one, its own threshold."""

    n: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    radius: float = np.inf

    @property
    def points(self) -> int:
        return int(self.n.sum())


def gap_table(b: Boxes, lo: int, hi: int, q: Query) -> np.ndarray:
    """Gaps of all query boxes (rows) to the boxes lo..hi."""
    total = np.zeros((len(q.n), hi - lo))
    for d in range(b.lo.shape[1]):
        apart = np.maximum(b.lo[None, lo:hi, d] - q.hi[:, None, d], q.lo[:, None, d] - b.hi[None, lo:hi, d])
        np.maximum(apart, 0.0, out=apart)
        total += apart * apart
    return np.sqrt(total)


def parts(b: Boxes, rows: int) -> Iterator[tuple[int, int]]:
    """Ranges of sequences whose tables of `rows` rows stay within TABLE numbers."""
    s = 0
    while s < b.size:
        last = max(s + 1, int(np.searchsorted(b.first, b.first[s] + max(1, TABLE // rows), "right")) - 1)
        yield s, min(last, b.size)
        s = last


def least_gaps(b: Boxes, q: Query) -> np.ndarray:
    """First bound of each sequence."""
    out = np.zeros(b.size)
    for s, e in parts(b, len(q.n)):
        lo, hi = int(b.first[s]), int(b.first[e])
        out[s:e] = np.minimum.reduceat(gap_table(b, lo, hi, q).min(0), b.first[s:e] - lo)
    return out


@dataclass(frozen=True)
class Padded:
    """Sequences of like size, a row each. c: points before each box and after the last one; past the end it stays."""

    which: np.ndarray
    boxes: np.ndarray  # numbers of the boxes, padded by the last one
    real: np.ndarray
    c: np.ndarray
    box_of: np.ndarray  # box of each point, the last one past the end


def padded(b: Boxes, which: np.ndarray, rows: int) -> Iterator[Padded]:
    size = np.concatenate(([0], np.cumsum(b.n)))
    size = (size[b.first[1:]] - size[b.first[:-1]])[which]  # points
    order = np.argsort(size, kind="stable")
    at = 0
    while at < len(order):
        least = max(1, int(size[order[at]]))
        upto = int(np.searchsorted(size[order], 2 * least, "right"))
        end = min(upto, at + max(1, TABLE // (rows * max(1, int(size[order[upto - 1]])))))
        of = which[order[at:end]]
        at = end
        width = int(np.diff(b.first)[of].max())
        place = np.arange(width)[None, :]
        real = place < np.diff(b.first)[of][:, None]
        boxes = np.minimum(b.first[of][:, None] + place, b.first[of + 1][:, None] - 1)
        n = np.where(real, b.n[boxes], 0)
        c = np.zeros((len(of), width + 1), np.int64)
        np.cumsum(n, axis=1, out=c[:, 1:])
        points = c[:, -1].copy()
        counts = n.copy()
        counts[np.arange(len(of)), real.sum(1) - 1] += points.max() - points  # up to the longest, as its last box
        box_of = np.repeat(np.broadcast_to(place, n.shape).ravel(), counts.ravel()).reshape(len(of), -1)
        yield Padded(of, boxes, real, c, box_of)


def aligned(p: Padded, n: np.ndarray, gap: np.ndarray, q: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Mean gaps of the stretches that begin at a box's start, and of those that finish at a box's end (inf: none).

    gap: (entries, boxes), q: points of each entry's query box, row: its sequence's row in the padded tables. Sums run
    from point to point, as a plain window does: where a mean lies on a threshold, the order of additions decides.
    """
    c = p.c[row]
    entry, m = np.arange(len(row))[:, None], c[:, -1][:, None]
    f = np.zeros((len(row), int(m.max()) + 1))
    np.cumsum(np.take_along_axis(gap, p.box_of[row], axis=1), axis=1, out=f[:, 1:])
    q = q[:, None]
    left, right, at = c[:, :-1] + q, c[:, 1:] - q, np.take_along_axis(f, c, axis=1)
    from_left = np.where(left <= m, f[entry, np.minimum(left, m)] - at[:, :-1], np.inf)
    from_right = np.where(right >= 0, at[:, 1:] - f[entry, np.maximum(right, 0)], np.inf)
    return np.maximum(0.0, from_left) / q, np.maximum(0.0, from_right) / q


def least_norms(b: Boxes, q: Query, which: np.ndarray) -> np.ndarray:
    """Second bound of the given sequences by sliding the query's boxes; a lower bound where none is shorter than the query."""
    out = np.full(b.size, np.inf)
    for p in padded(b, which, len(q.n)):
        n = np.where(p.real, b.n[p.boxes], 0)
        seqs, width = n.shape
        flat = p.boxes.ravel()
        gap = _gaps_of(b, flat, q).reshape(len(q.n) * seqs, width)
        row = np.tile(np.arange(seqs), len(q.n))
        left, right = aligned(p, n[row], np.where(p.real[row], gap, 0.0), np.repeat(q.n, seqs), row)
        real = p.real[row]
        both = np.minimum(np.where(real, left, np.inf), np.where(real, right, np.inf)).min(1)
        out[p.which] = both.reshape(len(q.n), seqs).min(0)
    return out[which]


def kept(b: Boxes, q: Query, eps: float) -> np.ndarray:
    """Numbers of the sequences that both bounds keep, of sequences no shorter than the query.

    The second bound is the least over the query's boxes and no less than the first one, so a sequence is kept by the
    first box that has both within eps; further boxes, ever more at once, meet only the sequences left over.
    """
    left, found, i = np.flatnonzero(b.total >= q.points), [], 0
    while i < len(q.n) and len(left):
        some, of = b.take(left) if len(left) < b.size else b, slice(i, 2 * i + 1)
        one = Query(q.n[of], q.lo[of], q.hi[of])
        near = np.flatnonzero(least_gaps(some, one) <= eps)
        near = near[least_norms(some, one, near) <= eps] if len(near) else near
        found.append(left[near])
        left, i = np.delete(left, near), 2 * i + 1
    return np.concatenate(found) if found else left[:0]


class Line:
    """Boxes in order of their places on one line, those of like width on it together: boxes are no nearer to each other
    than the stretches of the line that they cover."""

    def __init__(self, b: Boxes):
        axis = np.sqrt(np.arange(1, b.lo.shape[1] + 1) + 0.5)
        self.b, self.axis = b, axis / np.sqrt(axis @ axis)
        low, high = b.lo @ self.axis, b.hi @ self.axis
        width = np.maximum(high - low, 0.0)
        kind = np.where(width > 0, np.clip(np.ceil(np.log2(np.where(width > 0, width, 1.0))), -30, 1000), -31)
        self.order = np.lexsort((low, kind))
        self.low, kind = low[self.order], kind[self.order]
        self.corners = [(np.ascontiguousarray(b.lo[self.order, d]), np.ascontiguousarray(b.hi[self.order, d])) for d in range(b.lo.shape[1])]
        ends = np.concatenate(([0], np.flatnonzero(kind[1:] != kind[:-1]) + 1, [len(kind)])) if len(kind) else np.zeros(1, int)
        self.kinds = [(a, z, float(np.exp2(kind[a])) if kind[a] > -31 else 0.0) for a, z in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
        self.slack = 1e-12 + 64 * np.finfo(float).eps * float(max(np.abs(low).max(initial=0.0), np.abs(high).max(initial=0.0)))
        self.of = np.repeat(np.arange(b.size), np.diff(b.first))

    def near(self, lo: np.ndarray, hi: np.ndarray, reach: float) -> tuple[np.ndarray, np.ndarray]:
        """Numbers of the boxes within reach of a box, in order, and their gaps."""
        a, z = lo @ self.axis - reach - 2 * self.slack, hi @ self.axis + reach + 2 * self.slack
        found, gaps = [], []
        for s, e, width in self.kinds:
            s, e = s + int(np.searchsorted(self.low[s:e], a - width)), s + int(np.searchsorted(self.low[s:e], z, "right"))
            if s == e:
                continue
            gap = np.zeros(e - s)
            for d, (low, high) in enumerate(self.corners):
                apart = np.maximum(low[s:e] - hi[d], lo[d] - high[s:e])
                np.maximum(apart, 0.0, out=apart)
                apart *= apart
                gap += apart
            near = np.flatnonzero(np.sqrt(gap, out=gap) <= reach)
            found.append(self.order[s + near])
            gaps.append(gap[near])
        if not found:
            return np.zeros(0, np.int64), np.zeros(0)
        at, gap = np.concatenate(found), np.concatenate(gaps)
        order = np.argsort(at)
        return at[order], gap[order]

    def keeps(self, n: int, lo: np.ndarray, hi: np.ndarray, eps: float) -> np.ndarray:
        """Numbers of the sequences that both bounds keep by one box of n points.

        A mean of at most eps over n points has none over n * eps: the stretch lies in a run of boxes that near. One box
        of n points or more within eps is a stretch by itself; only other runs are measured.
        """
        at, gap = self.near(lo, hi, n * eps + 1e-9)
        if not len(at):
            return at
        of, count = self.of[at], self.b.n[at]
        alone = of[(gap <= eps) & (count >= n)]
        new = np.flatnonzero(np.concatenate(([True], (at[1:] != at[:-1] + 1) | (of[1:] != of[:-1]))))
        runs = np.setdiff1d(of[new[np.add.reduceat(count, new) >= n]], alone)
        if len(runs):
            some, one = self.b.take(runs), Query(np.array([n]), lo[None], hi[None])
            runs = runs[(least_gaps(some, one) <= eps) & (least_norms(some, one, np.arange(len(runs))) <= eps)]
        return np.concatenate((np.unique(alone), runs))


def kept_by_all(b: Boxes, queries: list[Query], eps: float) -> np.ndarray:
    """`kept` of many queries: (sequences, queries) of truth. Boxes that queries have in common are looked up once."""
    out = np.zeros((b.size, len(queries)), bool)
    if not (np.isfinite(b.lo).all() and np.isfinite(b.hi).all()) or eps > 0.01:  # a look-up would find most boxes
        for j, q in enumerate(queries):
            out[kept(b, q, eps), j] = True
        return out
    line, seen = Line(b), {}
    for j, q in enumerate(queries):
        for n, lo, hi in zip(q.n.tolist(), q.lo, q.hi, strict=True):
            key = n, lo.tobytes(), hi.tobytes()
            if key not in seen:
                seen[key] = line.keeps(n, lo, hi, eps)
            out[seen[key], j] = True
        out[b.total < q.points, j] = False
    return out


def _gaps_of(b: Boxes, boxes: np.ndarray, q: Query) -> np.ndarray:
    total = np.zeros((len(q.n), len(boxes)))
    for d in range(b.lo.shape[1]):
        apart = np.maximum(b.lo[boxes, d][None] - q.hi[:, None, d], q.lo[:, None, d] - b.hi[boxes, d][None])
        np.maximum(apart, 0.0, out=apart)
        total += apart * apart
    return np.sqrt(total)


def anchored_spans(b: Boxes, q: Query, which: np.ndarray, limit: float) -> tuple[np.ndarray, ...]:
    """(sequence, value, start, end) of all anchors within the limit: each box's cheapest stretch, as `kernels.box_norms`
    takes it. Positions are those of the whole sequence."""
    out: list[tuple[np.ndarray, ...]] = []
    for p in padded(b, which, len(q.n)):
        n = np.where(p.real, b.n[p.boxes], 0)
        seqs, width = n.shape
        gap = _gaps_of(b, p.boxes.ravel(), q).reshape(len(q.n) * seqs, width)
        row, size = np.tile(np.arange(seqs), len(q.n)), np.repeat(q.n, seqs)
        gap = np.where(p.real[row], gap, 0.0)
        left, right = aligned(p, n[row], gap, size, row)
        real = p.real[row]
        left, right = np.where(real, left, np.inf), np.where(real, right, np.inf)
        near = np.flatnonzero(np.minimum(left, right).min(1) <= limit + 1e-9)
        if not len(near):
            continue
        row, size, gap, left, right, real = row[near], size[near], gap[near], left[near], right[near], real[near]
        own = real & (p.boxes[row] >= b.own[0][p.which[row]][:, None]) & (p.boxes[row] < b.own[1][p.which[row]][:, None])
        c, count = p.c[row], n[row]
        least = np.full(gap.shape, np.inf)
        reach = 0
        while True:  # windows that begin `reach` boxes before the anchor, or end as many behind it
            ok_l = c[:, : width - reach] + size[:, None] >= c[:, 1 + reach :]
            ok_r = c[:, 1 + reach :] - size[:, None] <= c[:, : width - reach]
            if not (ok_l & real[:, reach:]).any() and not (ok_r & real[:, reach:]).any():
                break
            least[:, reach:] = np.minimum(least[:, reach:], np.where(ok_l, left[:, : width - reach], np.inf))
            least[:, : width - reach] = np.minimum(least[:, : width - reach], np.where(ok_r, right[:, reach:], np.inf))
            reach += 1
            if reach >= width:
                break
        start = np.full(gap.shape, np.iinfo(np.int64).max)
        value = least.copy()
        for k in range(reach):
            for ok, mean, x, of in (
                (c[:, : width - k] + size[:, None] >= c[:, 1 + k :], left[:, : width - k], c[:, : width - k], slice(k, width)),
                (c[:, 1 + k :] - size[:, None] <= c[:, : width - k], right[:, k:], c[:, 1 + k :] - size[:, None], slice(0, width - k)),
            ):
                better = ok & (mean <= least[:, of] + K.TIE) & np.isfinite(mean) & (x < start[:, of])
                value[:, of] = np.where(better, mean, value[:, of])
                start[:, of] = np.where(better, x, start[:, of])
        alone = count >= size[:, None]
        value, start = np.where(alone, gap, value), np.where(alone, c[:, :-1], start)
        e, j = np.nonzero(own & (value <= limit))
        length = np.where(alone, count, size[:, None])[e, j]
        begin = b.begin[p.which[row[e]]] + start[e, j]
        out.append((p.which[row[e]], value[e, j], begin + 1, begin + length))
    if not out:
        return np.zeros(0, np.int64), np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64)
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def merged(key: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Disjoint runs that cover the same positions of each key; touching runs become one."""
    if not len(key):
        return key, start, end
    order = np.lexsort((end, start, key))
    key, start, end = key[order], start[order], end[order]
    room = int(end.max()) + 2
    shift = np.concatenate(([0], np.cumsum(key[1:] != key[:-1]))) * room
    reach = np.maximum.accumulate(end + shift)
    new = np.flatnonzero(np.concatenate(([True], start[1:] + shift[1:] > reach[:-1] + 1)))
    last = np.append(new[1:], len(key)) - 1
    return key[new], start[new], reach[last] - shift[last]
