"""Least mean distances of many sequences at once. No Spark in here."""

from __future__ import annotations

import numpy as np


def least_means(q: np.ndarray, x: np.ndarray, starts: np.ndarray, limit: float) -> tuple[np.ndarray, np.ndarray]:
    """Starts (of the given ones) whose mean distance to q is within the limit, and that mean.

    x: points of many sequences one behind the other; starts: places from which len(q) points of one sequence follow.
    All starts are taken together, point by point of the query; those whose partial sum passes limit * length are given up.
    """
    k, most = len(q), limit * len(q) + 1e-12
    total = np.zeros(len(starts))
    for i in range(k):
        apart = x[starts + i] - q[i]
        total += np.sqrt(np.einsum("ij,ij->i", apart, apart))
        keep = total <= most
        if not keep.all():
            starts, total = starts[keep], total[keep]
            if not len(starts):
                break
    return starts, total / k


class Line:
    """Points in order of their places on one line. No two points lie nearer to each other than their places on it, so a
    stretch whose mean distance to a query is within a limit has, for each point of the query, a point whose place is
    within limit * length of that one's."""

    def __init__(self, x: np.ndarray):
        axis = np.sqrt(np.arange(1, x.shape[1] + 1) + 0.5)  # no two axes in a simple ratio, so that few points fall together
        self.axis = axis / np.sqrt(axis @ axis)
        places = x @ self.axis
        self.order = np.argsort(places, kind="stable")
        self.places = places[self.order]
        self.slack = 1e-12 + 64 * np.finfo(float).eps * float(np.abs(places[np.isfinite(places)]).max(initial=0.0))

    def starts(self, q: np.ndarray, limit: float) -> np.ndarray | None:
        """In order, the places of x that a stretch within the limit may begin at, by the query's point that has the fewest
        points near; None if these are no fewer than a quarter of all."""
        at, reach = q @ self.axis, limit * len(q) + 1e-12 + self.slack
        if not np.isfinite(at).all():
            return None
        low, high = np.searchsorted(self.places, at - reach, "left"), np.searchsorted(self.places, at + reach, "right")
        i = int(np.argmin(high - low))
        if high[i] - low[i] > len(self.order) / 4:
            return None
        starts = self.order[low[i] : high[i]] - i
        return np.sort(starts[starts >= 0])


def mean_table(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Mean distance of q to the len(q) points from each place of x on, whatever sequences they belong to."""
    k, m = len(q), max(0, len(x) - len(q) + 1)
    axes = [np.ascontiguousarray(x[:, d]) for d in range(x.shape[1])]
    total, apart, one = np.zeros(m), np.empty(m), np.empty(m)
    for i in range(k if m else 0):
        for d, axis in enumerate(axes):
            into = one if d else apart
            np.subtract(axis[i : i + m], q[i, d], out=into)
            np.multiply(into, into, out=into)
            if d:
                apart += one
        total += np.sqrt(apart, out=apart)
    return total / k


def spans(q: np.ndarray, x: np.ndarray, first: np.ndarray, room: np.ndarray, limits: list[float]) -> tuple[np.ndarray, ...]:
    """(sequence, limit, first place, last place) of the runs of stretches within each limit, of many sequences at once.

    first: where each sequence begins in x; room: how many places of it a stretch may begin at. A run goes on as long as
    its stretches overlap or touch.
    """
    means = mean_table(q, x)
    room = np.maximum(room, 0)
    seq = np.repeat(np.arange(len(first)), room)
    places = np.arange(len(seq)) - np.repeat(np.cumsum(room) - room, room) + first[seq]
    mean, out = means[places], []
    for limit in limits:
        at = np.flatnonzero(mean <= limit)
        if len(at):
            where, of = places[at], seq[at]
            new = np.flatnonzero(np.concatenate(([True], (np.diff(where) > len(q)) | (of[1:] != of[:-1]))))
            out.append((of[new], np.full(len(new), limit), where[new], where[np.append(new[1:], len(at)) - 1]))
    return tuple(np.concatenate(c) for c in zip(*out, strict=True)) if out else (np.zeros(0, np.int64), np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64))
