"""The engine on small collections: plans, edge cases, layouts, streams, SQL names."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from trailsearch.functions import columns, features
from trailsearch.operators import bounds, cut, distance
from trailsearch.plans import catalog, index, metrics, search, workload
from trailsearch.sources import curves, files, views
from trailsearch.streaming import cutter


def points(spark, **sequences):
    rows = [(k, i + 1, [float(x) for x in (v if isinstance(v, (list, tuple)) else [v])]) for k, s in sequences.items() for i, v in enumerate(s)]
    return spark.createDataFrame(rows, "seq_id string, pos long, vec array<double>")


@pytest.fixture(scope="module")
def trails(spark):
    p = files.fractal(spark, 30, 20, 70).cache()
    q = workload.draw_queries(p, 4, 1, 8, 30).cache()
    return p, q


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_all_bounds_hold_and_nothing_is_missed(trails):
    p, q = trails
    pairs = workload.pair_table(p, q, cut.cut(p), cut.cut(q)).cache()
    for r in pairs.collect():
        assert r["bound_gap"] <= r["bound_norm"] + 1e-9 <= r["dist"] + 2e-9
    assert all(r["missed"] == 0 for r in metrics.false_dismissals(pairs, workload.EPS_GRID).collect())
    for r in metrics.pruning_rates(pairs, [0.2]).collect():
        assert r["relevant"] <= r["by_norm"] <= r["by_gap"]


def test_answers_do_not_depend_on_the_cut_or_partitions(trails):
    p, q = trails
    want = rows(search.scan_answers(p, q, 0.2).select("query_id", "seq_id"))
    for boxes in (cut.cut(p), cut.fixed(p, 5, 3), cut.per_point(p), cut.per_sequence(p, 3), cut.cut(p.repartition(7), chunk=16)):
        got = search.range_search(p.repartition(3), index.flat(boxes, 3), q, 0.2, verify=True)
        assert rows(got.select("query_id", "seq_id")) == want


def test_boxes_tile_each_sequence(trails):
    p, _ = trails
    sizes = {r["seq_id"]: r["count"] for r in p.groupBy("seq_id").count().collect()}
    for seq_id, boxes in __import__("itertools").groupby(cut.cut(p, max_points=10).orderBy("seq_id", "start").collect(), key=lambda r: r["seq_id"]):
        at = 1
        for b in boxes:
            assert b["start"] == at and 1 <= b["n"] <= 10
            at += b["n"]
        assert at == sizes[seq_id] + 1


def test_layouts_agree(spark, trails, tmp_path):
    p, q = trails
    boxes, qb = cut.cut(p), cut.cut(q)
    want = None
    for layout in index.LAYOUTS:
        path = f"{tmp_path}/{layout}"
        index.build(boxes, path, 3, layout, fanout=8)
        stored = index.open_index(spark, path)
        got = rows(index.lookup(stored, qb, 0.2, 3).select("query_id", "qbox", "seq_id", "mbr_no"))
        want = want or got
        assert got == want
        if layout == "rtree":
            levels = spark.read.parquet(f"{path}_levels")
            assert rows(index.tree_lookup(stored, levels, qb, 0.2, 3).select("query_id", "qbox", "seq_id", "mbr_no")) == want
    flat_q = index.flat(qb, 3).select(F.col("seq_id").alias("query_id"), F.col("mbr_no").alias("qbox"), *[F.col(f"{s}_{d}").alias(f"q{s}_{d}") for d in range(3) for s in ("lo", "hi")])
    pairs = index.grid_pairs(index.flat(boxes, 3), flat_q, 0.2, 3, 8)
    gap = columns.box_gap_flat([(F.col(f"qlo_{d}"), F.col(f"qhi_{d}")) for d in range(3)], [(F.col(f"lo_{d}"), F.col(f"hi_{d}")) for d in range(3)])
    assert rows(pairs.where(gap <= 0.2).select("query_id", "qbox", "seq_id", "mbr_no")) == want


def test_look_up_reaches_the_scan(spark, trails, tmp_path):
    p, q = trails
    index.build(cut.cut(p), f"{tmp_path}/z", 3)
    one = cut.cut(q).limit(3).cache()
    plan = index.lookup(index.open_index(spark, f"{tmp_path}/z"), one, 0.1, 3)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastNestedLoopJoin" in plan and "start" not in plan.split("ReadSchema")[1][:200]
    assert "Or" in plan and "LessThanOrEqual(lo_0" in plan


def test_intervals(spark):
    p, q = points(spark, s=[0, 0, 1, 1, 0]), points(spark, q=[1, 1])
    spans = lambda eps: rows(distance.scan(p, q, [eps]).select("start", "end"))
    assert spans(0.4) == [(3, 4)] and spans(0.5) == [(2, 5)]
    got = bounds.intervals(cut.cut(p), cut.cut(q), [0.4])
    assert rows(got.select("side", "start", "end"))
    m = metrics.interval_measures(spark.createDataFrame([("q", "s", 0.1, "data", 1, 10)], "query_id string, seq_id string, eps double, side string, start long, end long"), spark.createDataFrame([("q", "s", 0.1, "data", 3, 14)], "query_id string, seq_id string, eps double, side string, start long, end long"), spark.createDataFrame([("q", "s", "data", 50)], "query_id string, seq_id string, side string, total long")).first()
    assert m["si_rate"] == pytest.approx(38 / 40) and m["recall"] == pytest.approx(8 / 10)
    merged = distance.merge_intervals(spark.createDataFrame([("a", 1, 3), ("a", 4, 5), ("a", 1, 3), ("a", 9, 9)], "k string, start long, end long"), ["k"])
    assert rows(merged) == [("a", 1, 5), ("a", 9, 9)]


def test_wider_involvement_only_adds_points(trails):
    p, q = trails
    boxes, qb = cut.cut(p), cut.cut(q)
    size = lambda how: {(r[0], r[1]): r[2] for r in metrics.interval_points(bounds.intervals(boxes, qb, [0.2], involve=how).where("side = 'data'"), ["query_id", "seq_id"]).collect()}
    least, most = size("argmin"), size("within")
    assert all(most[k] >= v for k, v in least.items()) and all(v <= size("ties").get(k, 0) for k, v in least.items())


def test_pruning_rate_is_null_if_nothing_can_be_pruned(spark):
    row = spark.range(1).select(metrics.rate(F.lit(100), F.lit(20), F.lit(10)).alias("a"), metrics.rate(F.lit(100), F.lit(100), F.lit(100)).alias("b")).first()
    assert row["a"] == pytest.approx(80 / 90) and row["b"] is None


def test_sum_of_all_pairs_misleads(spark):
    a, b = points(spark, a=[[0.0, 0.0]] * 9), points(spark, b=[[0.0, 0.1]] * 9)
    c, d = points(spark, c=[[0.0, 0.0]] * 3), points(spark, d=[[0.0, 0.2]] * 3)
    assert search.sum_pairs(a, b).first()["total"] == pytest.approx(8.1) and search.sum_pairs(c, d).first()["total"] == pytest.approx(1.8)
    assert distance.sequence_distance(a, b).first()["dist"] < distance.sequence_distance(c, d).first()["dist"]


def test_windows_miss_nothing(spark):
    rng = np.random.default_rng(5)
    s = points(spark, **{f"s{i}": (rng.random(60).cumsum() / 10 % 1).tolist() for i in range(6)})
    q = points(spark, **{f"q{i}": (rng.random(20).cumsum() / 10 % 1).tolist() for i in range(3)})
    want = set(rows(search.scan_answers(s, q, 0.15).select("query_id", "seq_id")))
    assert want <= set(rows(search.window_index(s, q, 8, 0.15)))


@pytest.mark.parametrize("pick", ["first", "middle", "medoid"])
def test_key_frames(trails, pick):
    p, q = trails
    keys = search.key_frames(p, cut.cut(p), pick)
    assert keys.count() == cut.cut(p).count()
    want = set(rows(search.scan_answers(p, q, 0.3).select("query_id", "seq_id")))
    got = set(rows(search.key_frame_search(p, cut.cut(p), q, 0.3, pick)))
    sides = {k: {r["seq_id"]: [] for r in x.select("seq_id").distinct().collect()} for k, x in (("p", p), ("q", q))}
    for k, x in (("p", keys), ("q", search.key_frames(q, cut.cut(q), pick))):
        for r in x.collect():
            sides[k][r["seq_id"]].append(np.array(r["vec"]))
    near = {(a, b) for a, x in sides["q"].items() for b, y in sides["p"].items() if min(np.linalg.norm(u - v) for u in x for v in y) <= 0.3}
    assert got == near and len(want & got) / len(want) > 0.5  # it may miss answers, and gives no bound on how many


def test_nearest_equal_the_scan(trails):
    p, q = trails
    by = {}
    for a, b, d in rows(distance.sequence_distance(p, q).select("query_id", "seq_id", "dist")):
        by.setdefault(a, []).append((round(d, 9), b))
    got = {}
    for r in search.top_k(p, cut.cut(p), q, 3).collect():
        got.setdefault(r["query_id"], []).append((round(r["dist"], 9), r["seq_id"]))
    assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v)[:3] for k, v in by.items()}


def test_edge_cases(spark):
    p, one = points(spark, a=[[0.1, 0.2]], b=[[0.5, 0.5]] * 3), points(spark, q=[[0.1, 0.2]])
    assert rows(search.range_search(p, index.flat(cut.cut(p), 2), one, 0.0, 2, verify=True).select("seq_id", "dist")) == [("a", 0.0)]
    assert search.range_search(p, index.flat(cut.cut(p), 2), one, 2.0, 2, verify=True).count() == 2
    none = p.where("false")
    assert cut.cut(none).count() == 0 and search.scan_answers(none, one, 1.0).count() == 0 and distance.sequence_distance(p, none).count() == 0
    with pytest.raises(Exception, match="unusable point"):
        views.validated(spark.createDataFrame([("a", 1, [0.0, None])], "seq_id string, pos long, vec array<double>"), 2).collect()


def test_reduction_keeps_bounds(spark, sf_dir):
    e = views.emb(spark, sf_dir).where("seq_id in ('0', '1')")
    full = {r[:2]: r[2] for r in rows(distance.mean_distance(e, e).select("seq_a", "seq_b", "dist"))}
    for less in (features.haar(e, 8), features.dft(e, 8)):
        for a, b, d in rows(distance.mean_distance(less, less).select("seq_a", "seq_b", "dist")):
            assert d <= full[a, b] + 1e-9


def test_curves(spark):
    cells = {(c, x, y): k for c, x, y, k in curves.curve_cells(3)}
    grid = spark.range(64).select((F.col("id") % 8).cast("int").alias("x"), F.floor(F.col("id") / 8).cast("int").alias("y"))
    for name, key in curves.KEYS.items():
        got = {(r["x"], r["y"]): r["k"] for r in grid.select("x", "y", key(F.col("x"), F.col("y"), 3).alias("k")).collect()}
        assert got == {(x, y): k for (c, x, y), k in cells.items() if c == name} and sorted(got.values()) == list(range(64))
    path = sorted((k, x, y) for (c, x, y), k in cells.items() if c == "hilbert")
    assert all(abs(a[1] - b[1]) + abs(a[2] - b[2]) == 1 for a, b in zip(path, path[1:], strict=False))


def test_sql_names(spark):
    columns.register(spark)
    r = spark.sql("SELECT seq_dist(array(0D, 0D), array(3D, 4D)) AS d, mbr_dist(array(0D), array(1D), array(3D), array(4D)) AS g, mcost(array(0D), array(1D), 2L, 0.3D) AS c, seq_min_mean_dist(array(array(0D), array(1D)), array(array(1D), array(0D), array(1D))) AS m").first()
    assert (r["d"], r["g"], r["m"]) == (5.0, 2.0, 0.0) and r["c"] == pytest.approx(0.65)
    boxes = spark.sql("SELECT * FROM cut_sequence(array(array(0D), array(.1D), array(.2D), array(.9D), array(1D)), 0.3D, 64)").collect()
    assert [(b["start"], b["n"]) for b in boxes] == [(1, 3), (4, 2)]
    assert spark.sql("SELECT * FROM curve_cells(2)").count() == 48


def test_files_round_trip(spark, trails, tmp_path):
    p, _ = trails
    files.write_points(p, f"{tmp_path}/p", 3, partitions=4)
    assert rows(files.read_points(spark, f"{tmp_path}/p")) == rows(p)
    files.flat(p, 3).write.option("header", True).csv(f"{tmp_path}/c")
    assert files.read_points(spark, f"{tmp_path}/c", "csv", 3).count() == p.count()
    p.write.json(f"{tmp_path}/j")
    assert files.read_points(spark, f"{tmp_path}/j", "json").count() == p.count()
    assert rows(views.unpack(views.pack(p))) == rows(p)


def test_stream_cuts_like_the_batch(spark, trails, tmp_path):
    p, _ = trails
    for k in range(4):  # each file holds the next stretch of all sequences
        p.where((F.col("pos") > 20 * k) & (F.col("pos") <= 20 * (k + 1))).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        import time

        time.sleep(0.05)
    last = p.groupBy("seq_id").agg((F.max("pos") + 1).alias("pos")).select("seq_id", "pos", F.lit(None).cast("array<double>").alias("vec"))
    last.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(p.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    run = cutter.cut_stream(stream).writeStream.format("memory").queryName("closed").outputMode("append").option("checkpointLocation", f"{tmp_path}/ck").trigger(availableNow=True).start()
    run.awaitTermination()
    assert rows(spark.table("closed").select("seq_id", "mbr_no", "start", "n")) == rows(cut.cut(p).select("seq_id", "mbr_no", "start", "n"))
    q = cut.cut(trails[1])
    assert cutter.continuous_query(spark.table("closed"), q, 0.1).count() == index.lookup(index.flat(cut.cut(p), 3), q, 0.1, 3).count()


@pytest.mark.parametrize("name", sorted(views.VIEWS))
def test_views_are_numbered_points_of_the_cube(spark, sf_dir, name):
    p = views.ts_bucket(spark, sf_dir, "day") if name == "ts_bucket" else views.VIEWS[name](spark, sf_dir)
    r = p.agg(F.count("*").alias("n"), F.countDistinct("seq_id", "pos").alias("d"), F.min("pos").alias("p"), F.min(F.array_min("vec")).alias("lo"), F.max(F.array_max("vec")).alias("hi")).first()
    assert r["n"] > 0 and r["n"] == r["d"] and r["p"] == 1 and r["lo"] >= -1e-9 and r["hi"] <= 1 + 1e-9


def test_catalog(spark, sf_dir):
    import __spark_entry__

    assert set(catalog.SQL) <= set(catalog.QUERIES) and set(catalog.QUERIES) <= set(__spark_entry__.queries())
    assert __spark_entry__.entry(spark).count() > 0
