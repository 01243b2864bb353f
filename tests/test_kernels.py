"""Worked examples and brute-force comparisons of the array kernels."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from trailsearch.functions import kernels as K


def gaps_counts(*pairs):
    g, n = zip(*pairs, strict=True)
    return np.array(n), np.array(g, float)


def test_weighted_bound_of_the_worked_example():
    n, g = gaps_counts((2, 4), (1, 6), (3, 5), (4, 5))
    value, start, end = K.box_norms(n, g, 12)
    assert value[1] == pytest.approx(20 / 12)
    assert (start[1], end[1]) == (1, 12)


def test_definition_and_growth_differ():
    n, g = gaps_counts((0, 1), (3, 1), (0, 1), (2, 1), (9, 1))
    assert K.box_norms(n, g, 3)[0][2] == pytest.approx(1.0)
    assert K.box_norms_greedy(n, g, 3)[0][2] == pytest.approx(5 / 3)


def test_right_aligned_stretch():
    n, g = gaps_counts((2, 5), (1, 4))
    value, start, end = K.box_norms(n, g, 6)
    assert value[1] == pytest.approx(8 / 6) and (start[1], end[1]) == (4, 9)


def test_large_anchor_stands_for_itself():
    n, g = gaps_counts((2, 5), (1, 9))
    value, start, end = K.box_norms(n, g, 6)
    assert value[1] == 1 and (start[1], end[1]) == (6, 14)


def cut_sizes(x, pad=0.3, cap=64, printed=False):
    x = np.array(x, float).reshape(len(x), -1)
    return np.diff(np.concatenate((np.flatnonzero(K.greedy_cut(x, np.array([0, len(x)]), pad, cap, printed)), [len(x)]))).tolist()


def test_cutter():
    assert cut_sizes([0, 0.1, 0.2, 0.9, 1.0]) == [3, 2]
    assert cut_sizes([0.5] * 10, cap=4) == [4, 4, 2]
    assert cut_sizes([0.5] * 10, cap=4, printed=True) == [5, 5]


def test_cutting_in_step_equals_one_by_one():
    rng = np.random.default_rng(3)
    parts = [rng.random((int(rng.integers(1, 60)), 3)).cumsum(0) % 1 for _ in range(40)]
    first = np.concatenate(([0], np.cumsum([len(p) for p in parts])))
    together = K.greedy_cut(np.concatenate(parts), first, 0.3, 8)
    alone = np.concatenate([K.greedy_cut(p, np.array([0, len(p)]), 0.3, 8) for p in parts])
    assert (together == alone).all()


def test_box_gap_placements():
    lo, hi = np.zeros(2), np.ones(2)
    for dx, dy in itertools.product((-2, 0, 2), repeat=2):
        d = np.array([dx, dy], float)
        want = np.sqrt((1 if dx else 0) + (1 if dy else 0))
        assert K.gaps((lo + d)[None], (hi + d)[None], lo, hi)[0] == pytest.approx(want)


def test_sliding_means_and_early_end():
    s, q = np.array([[0.0], [0], [1], [1], [0]]), np.array([[1.0], [1]])
    assert K.sliding_means(q, s).tolist() == [1, 0.5, 0, 0.5]
    assert K.least_mean(q, s, 0.1) == (0.0, 2)
    assert K.sliding_means(np.array([[0.0], [1]]), np.array([[1.0], [0], [1], [1]])).min() == 0
    assert K.least_mean(q, np.zeros((5, 1)), 0.5) == (float("inf"), -1)


def test_long_query_needs_swapped_roles():
    q, s = np.array([5.0] * 4 + [0] * 5)[:, None], np.array([3.0] * 4 + [1] * 2)[:, None]
    assert K.sliding_means(q, s).min() == pytest.approx(10 / 6)

    def least(n, lo, m, other):
        return min(float(K.aligned_windows(np.array(m), np.abs(np.array(other, float) - v), k)[1].min()) for k, v in zip(n, lo, strict=True))

    assert least([4, 5], [5, 0], [4, 2], [3, 1]) == pytest.approx(2.0)  # above the distance: would lose the answer
    assert least([4, 2], [3, 1], [4, 5], [5, 0]) == pytest.approx(1.0)


def literal(n, gap, q, j):
    """The definition by its two forms, for one anchor."""
    if n[j] >= q:
        return gap[j]
    out, r = np.inf, len(n)
    for k in range(j + 1):
        for last in range(j + 1, r):
            have = sum(n[k:last])
            if have < q <= have + n[last]:
                out = min(out, (sum(gap[i] * n[i] for i in range(k, last)) + gap[last] * (q - have)) / q)
    for p in range(j):
        for last in range(j, r):
            have = sum(n[p + 1 : last + 1])
            if have < q <= have + n[p]:
                out = min(out, (sum(gap[i] * n[i] for i in range(p + 1, last + 1)) + gap[p] * (q - have)) / q)
    return out


runs = st.lists(st.tuples(st.integers(0, 9), st.integers(1, 6)), min_size=1, max_size=7)


@settings(max_examples=300, deadline=None)
@given(runs, st.integers(1, 20))
def test_anchors_equal_the_definition(pairs, q):
    n, g = gaps_counts(*pairs)
    q = min(q, int(n.sum()))
    value = K.box_norms(n, g, q)[0]
    for j in range(len(n)):
        assert value[j] == pytest.approx(literal(n.tolist(), g.tolist(), q, j))
    assert K.least_norms(n, g[None], np.array([q]))[0] == pytest.approx(value.min())
    assert (K.box_norms_greedy(n, g, q)[0] >= value - 1e-9).all()


@settings(max_examples=200, deadline=None)
@given(runs, runs)
def test_bounds_hold_for_constant_runs(a, b):
    """Runs of constant points: box gaps are exact distances, so the bounds are as tight as they get."""
    (qn, qv), (sn, sv) = ((np.array([n for _, n in x]), np.array([v for v, _ in x], float)) for x in (a, b))
    d = K.sliding_means(np.repeat(qv, qn)[:, None], np.repeat(sv, sn)[:, None]).min()
    if qn.sum() > sn.sum():
        (qn, qv), (sn, sv) = (sn, sv), (qn, qv)
    gap = np.abs(qv[:, None] - sv[None])
    norm = K.least_norms(sn, gap, qn).min()
    assert gap.min() <= norm + 1e-9 <= d + 2e-9


def test_merged():
    assert K.merged([(5, 7), (1, 2), (3, 3), (9, 9)]) == [(1, 3), (5, 7), (9, 9)]


def test_haar_keeps_lengths():
    v = np.random.default_rng(0).random((5, 6))
    assert np.allclose((K.haar(v, 8) ** 2).sum(1), (v**2).sum(1))


def test_fractal_stays_in_the_cube():
    x = K.fractal_trail(np.random.default_rng(1), 200, 3, 0.4, 0.5, False)
    assert x.shape == (200, 3) and x.min() >= 0 and x.max() <= 1


def test_displaced_takes_each_middle_from_its_own_noise():
    v = np.random.default_rng(3).random((13, 3))
    want = np.zeros_like(v)
    want[0], want[-1] = v[0], v[-1]

    def halve(a, b, dev):
        if b - a > 1:
            mid = (a + b) // 2
            want[mid] = np.clip((want[a] + want[b]) / 2 + dev * v[mid], 0, 1)
            halve(a, mid, dev / 2)
            halve(mid, b, dev / 2)

    halve(0, 12, 0.4)
    assert np.array_equal(K.displaced(v[0], v[-1], 13, 0.4, 0.5, v.__getitem__), want)
    assert K.displaced(v[0], v[0], 1, 0.4, 0.5, v.__getitem__).tolist() == [v[0].tolist()]


def test_sums_run_from_point_to_point():
    """Means on a threshold fall to the side of a plain running sum (interpolated sums fell to the other)."""
    from trailsearch.functions import batch as B

    rng = np.random.default_rng(5)
    for _ in range(20):
        n, x = rng.integers(1, 20, 7), rng.random((7, 2))
        b = B.Boxes(n, x, x, np.array([0, 7]), np.array([0]), np.array([n.sum()]), (np.array([0]), np.array([7])))
        k, at = int(rng.integers(1, n.sum() + 1)), rng.random((1, 2))
        gap = K.gaps(x, x, at[0], at[0])
        f, c = np.concatenate(([0.0], np.cumsum(np.repeat(gap, n)))), np.concatenate(([0], np.cumsum(n)))
        want = min((f[a + k] - f[a]) / k for a in {*c[:-1].tolist(), *(c[1:] - k).tolist()} if 0 <= a <= c[-1] - k)
        assert K.least_norms(n, gap[None], np.array([k]))[0] == max(0.0, want)
        assert B.least_norms(b, B.Query(np.array([k]), at, at), np.array([0]))[0] == max(0.0, want)
        assert K.aligned_windows(n, gap, k)[1].min() == max(0.0, want)


def test_short_sequence_keeps_its_answer_where_the_sql_bound_loses_it():
    """A query of 3 points on a sequence of 2: the SQL slides the query's boxes and passes the distance, the engine does not."""
    duckdb = pytest.importorskip("duckdb")
    from trailsearch.functions import batch as B
    from trailsearch.operators.bounds import norms
    from trailsearch.plans import oracle as o

    q, s = np.array([[0.5, 0, 0], [1, 0, 0], [1, 0, 0]]), np.array([[0.0, 0, 0], [1, 0, 0]])
    row = lambda i, k, start, n, x: f"('{i}', {k}, {start}, {n}, {x}::DOUBLE, {x}::DOUBLE, 0::DOUBLE, 0::DOUBLE, 0::DOUBLE, 0::DOUBLE)"
    con, names = duckdb.connect(), "(seq_id, mbr_no, start, n, lo0, hi0, lo1, hi1, lo2, hi2)"
    con.sql(f"CREATE TABLE qbox AS SELECT * FROM (VALUES {row('q', 1, 1, 1, 0.5)}, {row('q', 2, 2, 2, 1)}) AS t{names}")
    con.sql(f"CREATE TABLE box AS SELECT * FROM (VALUES {row('s', 1, 1, 1, 0)}, {row('s', 2, 2, 1, 1)}) AS t{names}")
    con.sql("CREATE TABLE box_p AS SELECT seq_id, start AS pos, mbr_no AS run FROM box")
    by_sql = con.sql("WITH " + ", ".join([o.gaps(), o.stretches(), o.BOUNDS]) + " SELECT bn FROM bounds").fetchall()[0][0]
    b = B.Boxes(np.array([1, 1]), s, s, np.array([0, 2]), np.array([0]), np.array([2]), (np.array([0]), np.array([2])))
    exact = K.sliding_means(q, s).min()
    assert norms(b, B.Query(np.array([1, 2]), q[:2], q[:2]), np.array([0]))[0] <= exact == 0.25 < by_sql
