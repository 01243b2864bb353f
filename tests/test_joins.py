"""As-of join, overlaps and set operations."""

import numpy as np
from pyspark.sql import functions as F

from trailsearch.functions import kernels as K
from trailsearch.functions import batch, means, scan
from trailsearch.operators import bounds, cut, distance, joins, packed
from trailsearch.plans import catalog, index, search, workload
from trailsearch.sources import files


def test_joins(spark):
    p = files.fractal(spark, 8, 20, 40).cache()
    boxes = cut.cut(p).cache()
    inside = p.join(boxes.withColumnRenamed("seq_id", "s"), (F.col("seq_id") == F.col("s")) & F.col("pos").between(F.col("start"), F.col("start") + F.col("n") - 1))
    key = lambda df: sorted(map(tuple, df.select("seq_id", "pos", "mbr_no").collect()))
    assert key(joins.latest_box(p, boxes)) == key(inside)
    q = workload.draw_queries(p, 2, 1, 8, 12).cache()
    first, exact = search.phase_gap(index.flat(boxes, 3), cut.cut(q), 0.2, 3), search.scan_answers(p, q, 0.2)
    assert joins.dropped(first, exact).count() == first.count() - exact.count()
    assert joins.agreed(first, exact).count() == exact.count()
    assert joins.pruned(p, exact).count() == 8 - exact.select("seq_id").distinct().count()
    spans = distance.scan(p, q, [0.2]).where("side = 'data'")
    both = joins.overlaps(spans, spans)
    assert both.where("query_a = query_b").count() >= spans.count() and both.where("start > end").count() == 0


def test_a_document_shorter_than_the_passage_holds_no_passage(spark, tmp_path):
    spark.createDataFrame([(1, "plain words here and more", "en"), (2, "words", "en"), (3, "so plain words here and more of it", "en")], "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(7, "plain words here and more")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert sorted(map(tuple, catalog.passage_search(spark, str(tmp_path)).collect())) == [("7", "1", 1), ("7", "3", 2)]


def test_slabs_of_the_tree_are_cut_at_exact_ranks(spark):
    values = spark.range(30_000, numPartitions=5).select((F.floor(F.col("id") * 7919 % 30_000 / 3) / 30_011.0).alias("x")).cache()  # each value three times
    ordered = sorted(r[0] for r in values.collect())
    ranks = [1, 2, 3, 4, *(i * 30_000 // 47 for i in range(1, 47)), 29_999, 30_000]
    assert index.at_ranks(values, ranks) == [ordered[r - 1] for r in ranks] and index.at_ranks(values, []) == []


def test_runs_of_many_sequences_at_once_equal_those_of_each(spark):
    rng = np.random.default_rng(3)
    seqs = [rng.random((n, 3)).cumsum(0) / 4 % 1 for n in (5, 40, 12, 70, 11)]
    q, eps = seqs[1][6:18].copy(), [0.05, 0.3, 0.5]
    size = np.array([len(s) for s in seqs])
    first = np.cumsum(size) - size
    got = [tuple(r) for r in zip(*(c.tolist() for c in scan.spans(q, np.concatenate(seqs), first, size - len(q) + 1, eps)), strict=True)]
    want = []
    for e in eps:
        for i, s in enumerate(seqs):
            if len(s) >= len(q):
                at = np.flatnonzero(K.sliding_means(q, s) <= e)
                want += [(i, e, int(first[i] + g[0]), int(first[i] + g[-1])) for g in np.split(at, np.flatnonzero(np.diff(at) > len(q)) + 1) if len(g)]
    assert got == want and len(want) > 3


def test_self_join_by_blocks_finds_all_pairs_without_a_broadcast(spark):
    p = files.fractal(spark, 24, 10, 40).cache()
    want = sorted((r["query_id"], r["seq_id"], round(r["dist"], 9)) for r in search.scan_answers(p, p, 0.3).where("query_id < seq_id").collect())
    for block in (100, 100_000):
        df = search.self_join(p, cut.cut(p), 0.3, block=block)
        assert sorted((r["seq_a"], r["seq_b"], round(r["dist"], 9)) for r in df.collect()) == want and len(want) > 5
        assert "Broadcast" not in df._jdf.queryExecution().executedPlan().toString()


def test_pairs_kept_box_by_box_are_those_of_both_bounds(spark):
    p = files.fractal(spark, 30, 20, 70).cache()
    q = workload.draw_queries(p, 4, 1, 8, 30).cache()
    boxes, asked = cut.cut(p, max_points=8).cache(), cut.cut(q, max_points=8).cache()
    for eps in (0.02, 0.1):
        want = bounds.sequence_bounds(boxes, asked, eps=eps).where("qlen <= slen")
        assert sorted(map(tuple, bounds.kept(boxes, asked, eps).collect())) == sorted((r["query_id"], r["seq_id"]) for r in want.collect())


def test_blocks_of_a_self_join_are_not_copied_for_each_of_their_partners(spark):
    p = files.fractal(spark, 40, 10, 40).cache()
    plan = search.self_join(p, cut.cut(p), 0.3, block=50)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan and "sequence(0" not in plan  # a block is one value, read where it lies


def test_stretches_that_may_be_near_hold_all_that_are(spark):
    rng = np.random.default_rng(5)
    seqs = sorted((np.clip(rng.random(3) + rng.normal(0, 0.04, (n, 3)).cumsum(0), 0, 1) for n in (1, 2, 3, 9, 9, 40, 41, 70, 130, 200)), key=len)
    seqs[4][3, 1], seqs[7][5, 0] = np.nan, np.inf  # nothing is said about these
    s = means.sums(np.concatenate(seqs), np.array([len(x) for x in seqs]))
    answers = measured = 0
    for i, q in enumerate(seqs):
        for eps in (0.1, 0.4):
            base, since = int(s.first[i]), i
            near = means.near_sequences(s, i, s, since, eps)
            seq, at = means.near_places(s, i, s, near, eps, means.halves(s, len(q), base), base)
            hit, mean = means.least_means(s, i, s, at, eps)
            got = {(int(seq[h]), int(at[h] - s.first[seq[h]])): m for h, m in zip(hit, mean, strict=True)}
            every = [(j, o, m) for j in range(i, len(seqs)) for o, m in enumerate(K.sliding_means(q, seqs[j]))]
            want = {(j, o): m for j, o, m in every if m <= eps}
            assert got.keys() == want.keys() and all(abs(got[x] - want[x]) < 1e-12 for x in want)
            answers, measured = answers + len(want), measured + len(at)
    assert answers > 50 and measured < 20 * answers


def _word_like(rng, n: int) -> np.ndarray:
    return rng.integers(0, 4, (n, 3)) / 4.0


def test_many_queries_looked_up_together_keep_what_each_keeps():
    rng = np.random.default_rng(7)

    def boxes(seqs):
        x, size = np.concatenate(seqs), np.array([len(s) for s in seqs])
        first = np.concatenate(([0], np.cumsum(size)))
        at = np.flatnonzero(K.greedy_cut(x, first, 0.3, 16))
        ends = np.searchsorted(at, first)
        return batch.Boxes(np.diff(np.append(at, len(x))), np.minimum.reduceat(x, at), np.maximum.reduceat(x, at), ends, np.zeros(len(size), np.int64), size, (ends[:-1], ends[1:]))

    seqs = [_word_like(rng, n) for n in rng.integers(3, 60, 80)]
    b, q = boxes(seqs), boxes([s[2:9] for s in seqs[:10] if len(s) > 9] + [_word_like(rng, 5), rng.random((6, 3))])
    queries = [q.query(i) for i in range(q.size)]
    for eps in (1e-9, 0.005, 0.2):
        got = batch.kept_by_all(b, queries, eps)
        for j, one in enumerate(queries):
            assert np.flatnonzero(got[:, j]).tolist() == sorted(batch.kept(b, one, eps).tolist())
        assert 0 < got.sum() < got.size


def test_stretches_begin_only_where_a_point_of_the_query_has_one_near():
    rng = np.random.default_rng(8)
    x = _word_like(rng, 4000)
    x[700:706], x[3990:3996] = x[100:106], x[100:106]
    line = scan.Line(x)
    for limit in (1e-9, 1e-3):
        q = x[100:106] + limit / 10
        starts = line.starts(q, limit)
        every = np.arange(len(x) - len(q) + 1)
        want = scan.least_means(q, x, every, limit)
        got = scan.least_means(q, x, starts[starts <= every[-1]], limit)
        good = lambda r: [(s, m) for s, m in zip(*r, strict=True) if m <= limit]
        assert good(got) == good(want) and len(good(want)) >= 3 and len(starts) < 400
    assert line.starts(x[100:106], 5.0) is None and line.starts(np.full((2, 3), np.nan), 1e-9) is None


def test_packed_rows_are_cut_where_they_lie(spark):
    p = files.fractal(spark, 12, 3, 260).cache()
    for chunk, reach in ((1 << 16, 4096), (40, 6)):
        rows = packed.pack_points(p, 1, 1 << 40)
        got = packed.cut_rows(rows, cut.PAD, 8, reach=reach, chunk=chunk)
        want = packed.pack_boxes(cut.cut(p, max_points=8, chunk=chunk), reach, chunk).select(*got.columns)
        assert sorted(map(str, got.collect())) == sorted(map(str, want.collect()))
    plan = cut.cut(rows, max_points=8)._jdf.queryExecution().analyzed().toString()
    assert plan.count("MapInArrow") == 2 and "Repartition" not in plan  # one of them makes the trails


def test_pairs_kept_may_come_as_a_row_per_sequence(spark):
    p = files.fractal(spark, 30, 20, 70).cache()
    q = workload.draw_queries(p, 4, 1, 8, 30).cache()
    rows, asked = packed.pack_boxes(cut.cut(p, max_points=8)).cache(), cut.held(q, max_points=8)
    for eps in (0.005, 0.1):
        lists = bounds.kept(rows, asked, eps, listed=True)
        pairs = lists.select(F.explode("wanted").alias("query_id"), "seq_id")
        assert sorted(map(tuple, pairs.collect())) == sorted(map(tuple, bounds.kept(rows, asked, eps).collect()))
        some = distance.sequence_distance(p, q, 0.1, lists).collect()
        assert sorted(some) == sorted(distance.sequence_distance(p, q, 0.1, pairs).collect()) and some
