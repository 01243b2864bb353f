"""Array kernels of the sequence operators. No Spark in here."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

#: Means closer than this are equally cheap.
TIE = 1e-12
#: Fewer sequences than this are cut point by point; more are cut in step with each other.
IN_STEP = 12


def _cost(sides: np.ndarray, pad: np.ndarray, count) -> np.ndarray:
    """Product of padded sides in the order of dimensions, per point; in logarithms for many dimensions."""
    if len(pad) > 32:
        return np.log(sides + pad).sum(-1) - np.log(count)
    out = sides[..., 0] + pad[0]
    for d in range(1, len(pad)):
        out = out * (sides[..., d] + pad[d])
    return out / count


def greedy_cut(x: np.ndarray, first: np.ndarray, pad, max_points: int, printed_cap: bool = False) -> np.ndarray:
    """Marks the points at which a new box starts. first: where each sequence starts in x, with the end.

    A point joins the open box unless that raises the box's cost per point, or the box is full.
    """
    n = x.shape[1]
    pad = np.broadcast_to(np.asarray(pad, float), (n,))
    full = max_points + 1 if printed_cap else max_points
    starts = np.zeros(len(x), bool)
    sizes = np.diff(first)
    starts[first[:-1][sizes > 0]] = True
    alone = float(_cost(np.zeros(n), pad, 1))
    if len(sizes) >= IN_STEP:
        order = np.argsort(-sizes, kind="stable")
        begin, ends = first[:-1][order], sizes[order]
        live = int((ends > 0).sum())
        lo, hi = x[begin[:live]].copy(), x[begin[:live]].copy()
        count, cost = np.ones(live), np.full(live, alone)
        for t in range(1, int(ends[0]) if live else 0):
            live = int(np.searchsorted(-ends, -t))
            lo, hi, count, cost = lo[:live], hi[:live], count[:live], cost[:live]
            p = x[begin[:live] + t]
            low, high = np.minimum(lo, p), np.maximum(hi, p)
            more = _cost(high - low, pad, count + 1)
            new = (more > cost) | (count >= full)
            starts[begin[:live][new] + t] = True
            lo, hi = np.where(new[:, None], p, low), np.where(new[:, None], p, high)
            count, cost = np.where(new, 1, count + 1), np.where(new, alone, more)
        return starts
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if a == b:
            continue
        lo = hi = x[a]
        count, cost = 1, alone
        for i in range(a + 1, b):
            p = x[i]
            low, high = np.minimum(lo, p), np.maximum(hi, p)
            more = float(_cost(high - low, pad, count + 1))
            if more > cost or count >= full:
                starts[i] = True
                lo = hi = p
                count, cost = 1, alone
            else:
                lo, hi, count, cost = low, high, count + 1, more
    return starts


def sliding_means(q: np.ndarray, s: np.ndarray) -> np.ndarray:
    """Mean distance of the shorter sequence to each stretch of the longer one, by offset."""
    if len(q) > len(s):
        q, s = s, q
    k, m = len(q), len(s)
    total = np.zeros(m - k + 1)
    for i in range(k):  # one row of distances at a time: memory grows with the longer side only
        total += np.sqrt(((s[i : i + m - k + 1] - q[i]) ** 2).sum(1))
    return total / k


def least_mean(q: np.ndarray, s: np.ndarray, limit: float) -> tuple[float, int]:
    """Least mean and its first offset; offsets whose partial sum passes limit * length are given up (inf, -1 if all)."""
    if len(q) > len(s):
        q, s = s, q
    k, m = len(q), len(s)
    alive, total = np.arange(m - k + 1), np.zeros(m - k + 1)
    for i in range(k):
        total += np.sqrt(((s[alive + i] - q[i]) ** 2).sum(1))
        keep = total <= limit * k + 1e-12
        alive, total = alive[keep], total[keep]
        if not len(alive):
            return float("inf"), -1
    best = int(np.argmin(total))
    return float(total[best] / k), int(alive[best])


def gaps(lo: np.ndarray, hi: np.ndarray, qlo: np.ndarray, qhi: np.ndarray) -> np.ndarray:
    """Distance of a query box to each of many boxes."""
    apart = np.maximum(0.0, np.maximum(lo - qhi, qlo - hi))
    return np.sqrt((apart * apart).sum(-1))


def aligned_windows(counts: np.ndarray, gap: np.ndarray, q: int) -> tuple[np.ndarray, np.ndarray]:
    """Starts and mean gaps of all stretches of q points that begin at a box's start or finish at a box's end.

    The gap is spread over a box's points; any stretch's sum is a difference of two running sums, taken from point to
    point. Sorted by start, those that begin at a box first.
    """
    c = np.concatenate(([0], np.cumsum(counts)))
    f = np.concatenate(([0.0], np.cumsum(np.repeat(gap, counts))))
    left = c[:-1][c[:-1] + q <= c[-1]]
    right = c[1:][c[1:] - q >= 0] - q
    x = np.concatenate((left, right))
    x = x[np.argsort(x, kind="stable")]
    return x, np.maximum(0.0, f[x + q] - f[x]) / q


def box_norms(counts: np.ndarray, gap: np.ndarray, q: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Normalised distance of each box as anchor, and the points (start, end, 1-based) that take part in it.

    A box with q points or more stands for itself, all its points take part. Else the cheapest aligned stretch that
    holds the whole box counts (ties: the smallest start). inf where no stretch holds it.
    """
    c = np.concatenate(([0], np.cumsum(counts)))
    x, mean = aligned_windows(counts, gap, q)
    value, start, end = gap.astype(float).copy(), c[:-1] + 1, c[1:].copy()
    short = np.flatnonzero(counts < q)
    if not len(short):
        return value, start, end
    if not len(x):
        value[short] = np.inf
        return value, start, end
    for part in np.array_split(short, max(1, len(short) * len(x) // 1_000_000)):  # bounded tables for long sequences
        around = (x <= c[part][:, None]) & (x + q >= c[part + 1][:, None])
        means = np.where(around, mean, np.inf)
        least = means.min(1)
        k = (means <= least[:, None] + TIE).argmax(1)
        value[part] = np.where(np.isfinite(least), means[np.arange(len(part)), k], np.inf)
        start[part], end[part] = x[k] + 1, x[k] + q
    return value, start, end


def least_norms(counts: np.ndarray, gap: np.ndarray, q: np.ndarray) -> np.ndarray:
    """For each of many query boxes (rows of gap, point counts q) the cheapest aligned stretch's mean; inf if none fits."""
    c = np.concatenate(([0], np.cumsum(counts)))
    f = np.concatenate((np.zeros((len(gap), 1)), np.cumsum(np.repeat(gap, counts, axis=1), axis=1)), 1)
    row = np.arange(len(gap))[:, None]
    left, right = c[None, :-1] + q[:, None], c[None, 1:] - q[:, None]
    from_left = np.where(left <= c[-1], f[row, np.minimum(left, c[-1])] - f[:, c[:-1]], np.inf)
    from_right = np.where(right >= 0, f[:, c[1:]] - f[row, np.maximum(right, 0)], np.inf)
    return np.maximum(0.0, np.minimum(from_left.min(1), from_right.min(1))) / q


def box_norms_greedy(counts: np.ndarray, gap: np.ndarray, q: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The same by growth: always take in the neighbour with the smaller gap (ties: the left) until q points take part."""
    c = np.concatenate(([0], np.cumsum(counts)))
    value, start, end = gap.astype(float).copy(), c[:-1] + 1, c[1:].copy()
    for j in np.flatnonzero(counts < q):
        a = b = int(j)
        have, total = int(counts[j]), float(counts[j] * gap[j])
        lo, hi = int(c[j]), int(c[j + 1])
        while have < q and (a > 0 or b + 1 < len(counts)):
            to_left = a > 0 and (b + 1 == len(counts) or gap[a - 1] <= gap[b + 1])
            k = a - 1 if to_left else b + 1
            take = min(int(counts[k]), q - have)
            total += take * float(gap[k])
            have += take
            if to_left:
                a, lo = k, lo - take
            else:
                b, hi = k, hi + take
        value[j], start[j], end[j] = (total / q, lo + 1, hi) if have == q else (np.inf, 1, 0)
    return value, start, end


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Sorted disjoint runs that cover the same positions; touching runs become one."""
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1] + 1:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def fractal_trail(rng: np.random.Generator, length: int, dims: int, dev: float, scale: float, centred: bool) -> np.ndarray:
    """Random end points; each gap's middle is displaced by a random amount that shrinks from level to level."""
    first, last = rng.random(dims), rng.random(dims)
    return displaced(first, last, length, dev, scale, lambda mid: rng.random((len(mid), dims)) - (0.5 if centred else 0.0))


def displaced(first: np.ndarray, last: np.ndarray, length: int, dev: float, scale: float, noise: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
    """A trail between two points by midpoint displacement, level by level. noise: amounts for the given positions."""
    x = np.zeros((length, len(first)))
    x[0], x[-1] = first, last
    level = [(0, length - 1)]
    while level:
        level = [(a, b) for a, b in level if b - a > 1]
        if not level:
            break
        a, b = np.array(level).T
        mid = (a + b) // 2
        x[mid] = np.clip((x[a] + x[b]) / 2 + dev * noise(mid), 0, 1)
        level = [p for lo, m, hi in zip(a.tolist(), mid.tolist(), b.tolist(), strict=True) for p in ((lo, m), (m, hi))]
        dev *= scale
    return x


def haar(v: np.ndarray, keep: int) -> np.ndarray:
    """First coefficients of the orthonormal Haar transform of each row (rows are padded by zeros to a power of two)."""
    n = 1 << max(0, (v.shape[1] - 1).bit_length())
    x = np.zeros((len(v), n))
    x[:, : v.shape[1]] = v
    done: list[np.ndarray] = []
    while x.shape[1] > 1:
        done.append((x[:, 0::2] - x[:, 1::2]) / np.sqrt(2))
        x = (x[:, 0::2] + x[:, 1::2]) / np.sqrt(2)
    return np.concatenate([x, *done[::-1]], 1)[:, :keep]
