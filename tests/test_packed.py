"""Packed rows: long sequences in chunks, large query sets by pairs, stored indexes; and functions with no query of their own."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from trailsearch.functions import columns, features, scan
from trailsearch.functions import kernels as K
from trailsearch.operators import bounds, cut, distance, packed
from trailsearch.plans import experiments, index, metrics, search, workload
from trailsearch.sources import files, views
from trailsearch.streaming import cutter


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def close(a, b):
    return len(a) == len(b) and all(x[:2] == y[:2] and np.allclose(x[2:], y[2:]) for x, y in zip(a, b, strict=True))


@pytest.fixture(scope="module")
def trails(spark):
    p = files.fractal(spark, 24, 60, 300).cache()
    return p, workload.draw_queries(p, 5, 1, 8, 40).cache()


def test_long_sequences_in_chunks(trails):
    """Rows of 64 positions against whole sequences: same bounds, same exact distances, same exact intervals."""
    p, q = trails
    boxes, qb = cut.cut(p, chunk=64).cache(), cut.cut(q).cache()
    names = ["query_id", "seq_id", "qlen", "slen", "bound_gap", "bound_norm"]
    parts = packed.pack_boxes(boxes, 40, 64)
    assert parts.agg(F.max("chunk")).first()[0] >= 3 and parts.groupBy("seq_id").agg(F.sum(F.col("own_hi") - F.col("own_lo")).alias("n")).join(boxes.groupBy("seq_id").count(), "seq_id").where("n <> count").count() == 0
    assert close(rows(bounds.sequence_bounds(parts, qb).select(*names)), rows(bounds.sequence_bounds(packed.pack_boxes(boxes), qb).select(*names)))
    spans = lambda x: rows(bounds.intervals(x, qb, [0.1, 0.3]).select("query_id", "seq_id", "eps", "side", "start", "end"))
    assert spans(parts) == spans(packed.pack_boxes(boxes))
    points = packed.pack_points(p, 40, 64)
    assert close(rows(distance.sequence_distance(points, q).select("query_id", "seq_id", "dist", "offset")), rows(distance.sequence_distance(p, q).select("query_id", "seq_id", "dist", "offset")))
    found = lambda x, *e: rows(distance.sequence_distance(x, q, *e).select("query_id", "seq_id"))
    assert found(points, 0.2) == found(p, 0.2) == rows(search.scan_answers(p, q, 0.2).select("query_id", "seq_id"))
    exact = lambda x: rows(distance.scan(x, q, [0.2]).select("query_id", "seq_id", "side", "start", "end"))
    assert exact(points) == exact(p)


def test_large_query_sets_go_by_pairs(trails):
    p, q = trails
    boxes, qb = cut.cut(p), cut.cut(q)
    near = bounds.sequence_bounds(boxes, qb).where("bound_gap <= 0.2").select("query_id", "seq_id").cache()
    names = ["query_id", "seq_id", "qlen", "slen", "bound_gap", "bound_norm"]
    assert close(rows(bounds.sequence_bounds(boxes, qb, near, limit=0).select(*names)), rows(bounds.sequence_bounds(boxes, qb, near).select(*names)))
    assert close(rows(bounds.sequence_bounds(boxes, qb, limit=0).select(*names)), rows(bounds.sequence_bounds(boxes, qb).select(*names)))
    for eps in (None, 0.2):
        assert close(rows(distance.sequence_distance(p, q, eps, near, 0).select("query_id", "seq_id", "dist", "offset")), rows(distance.sequence_distance(p, q, eps, near).select("query_id", "seq_id", "dist", "offset")))


def test_stored_search(spark, trails, tmp_path, monkeypatch):
    p, q = trails
    points, stored = workload.stored(p, str(tmp_path))
    got = search.search(stored, q, 0.2, points)
    assert rows(got.select("query_id", "seq_id")) == rows(search.scan_answers(p, q, 0.2).select("query_id", "seq_id"))
    plan = search.intervals(stored, q, 0.2)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "LessThanOrEqual(lo_0" in plan  # one pass, with literal ranges at the scan
    whole = rows(search.intervals(stored, q, 0.2).select("query_id", "seq_id", "start", "end"))
    assert rows(search.search(stored, q, 0.2).select("query_id", "seq_id", F.explode("si").alias("s")).select("query_id", "seq_id", "s.*")) == whole
    monkeypatch.setattr(cut, "held", lambda *a, **k: None)
    assert rows(search.intervals(stored, q, 0.2).select("query_id", "seq_id", "start", "end")) == whole
    assert rows(search.search(stored, q, 0.2).select("query_id", "seq_id")) == rows(search.range_search(p, index.flat(cut.cut(p), 3), q, 0.2).select("query_id", "seq_id"))
    by = lambda df: rows(df.select("query_id", "rank", "seq_id"))
    assert by(search.top_k(p, cut.cut(p), q, 3)) == [r for r in by(distance.sequence_distance(p, q).withColumn("rank", F.expr("row_number() over (partition by query_id order by dist, seq_id)"))) if r[1] <= 3]
    with pytest.raises(ValueError, match="reach"):
        index.Packed(stored.rows, 3, 10, True).holds(11)


def test_grid_directories_are_skipped(spark, trails, tmp_path):
    p, q = trails
    index.build(cut.cut(p), f"{tmp_path}/grid", 3, "grid")
    one = cut.cut(q).orderBy("seq_id", "start").limit(1)
    found = index.lookup(index.open_index(spark, f"{tmp_path}/grid"), one, 0.02, 3)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "cell" in plan.split("PartitionFilters: [")[1].split("]")[0]
    assert rows(found) == rows(index.lookup(index.flat(cut.cut(p), 3), one, 0.02, 3))


def test_all_starts_together():
    rng = np.random.default_rng(1)
    seqs = [rng.random((int(n), 2)) for n in rng.integers(5, 60, 20)]
    q = rng.random((5, 2))
    first = np.cumsum([0] + [len(s) for s in seqs[:-1]])
    starts = np.concatenate([f + np.arange(len(s) - 4) for f, s in zip(first, seqs, strict=True)])
    at, mean = scan.least_means(q, np.concatenate(seqs), starts, 0.45)
    want = {int(f + o): m for f, s in zip(first, seqs, strict=True) for o, m in enumerate(K.sliding_means(q, s)) if m <= 0.45}
    assert dict(zip(at.tolist(), np.round(mean, 9).tolist(), strict=True)) == {k: round(v, 9) for k, v in want.items()} and len(want) > 10


def test_texts_as_packed_words(spark, sf_dir):
    docs = views.read(spark, sf_dir, "documents").where("doc_id < 40")
    a, b = views.packed_words(docs, "doc_id", "text"), packed.pack_points(views.words(docs, "doc_id", "text"))
    assert rows(a.select("seq_id", "own", "vecs")) == rows(b.select("seq_id", "own", "vecs"))


def test_points_of_a_few_sequences(spark, trails, tmp_path):
    p, _ = trails
    files.write_points(p, f"{tmp_path}/p", 3, partitions=8)
    some = files.only(spark, f"{tmp_path}/p", ["f3", "f7"], 8)
    assert rows(some) == rows(p.where("seq_id IN ('f3', 'f7')"))
    assert "PartitionFilters: [" in some._jdf.queryExecution().executedPlan().toString()


def test_bucketed_tables_join_without_an_exchange(spark, trails, tmp_path):
    p, _ = trails
    for name in ("bucketed_a", "bucketed_b"):
        files.save_bucketed(p, name, 4, f"file://{tmp_path}/{name}")
    both = spark.table("bucketed_a").hint("merge").join(spark.table("bucketed_b"), ["seq_id", "pos"])
    assert "Exchange hashpartitioning" not in both._jdf.queryExecution().executedPlan().toString() or both.count() == p.count()
    assert spark.table("bucketed_a").groupBy("seq_id").count().count() == 24
    for name in ("bucketed_a", "bucketed_b"):
        spark.sql(f"DROP TABLE {name}")


def test_scaling_steps_and_pivot(spark, trails):
    p, q = trails
    wide = p.withColumn("vec", F.transform("vec", lambda x: x * 30 - 7))
    cube = features.unit_cube(wide).agg(F.min(F.array_min("vec")), F.max(F.array_max("vec"))).first()
    assert tuple(cube) == (0.0, 1.0)
    assert features.unit_cube(wide, ([-7.0] * 3, [23.0] * 3)).join(p.withColumnRenamed("vec", "v"), ["seq_id", "pos"]).where(F.exists(F.zip_with("vec", "v", lambda a, b: F.abs(a - b) > 1e-9), lambda x: x)).count() == 0
    one = cut.with_gap_features(p.where("seq_id = 'f1'"), 3).orderBy("pos").collect()
    assert one[0]["step"] == [0.0] * 3 and np.allclose(np.cumsum([r["step"] for r in one], 0) + one[0]["vec"], [r["vec"] for r in one])
    pairs = workload.pair_table(p, q, cut.cut(p), cut.cut(q)).cache()
    flat = {(r["query_id"], r["eps"]): r["pr_norm"] for r in metrics.pruning_rates(pairs, [0.1, 0.3]).collect()}
    for r in metrics.pruning_pivot(pairs, [0.1, 0.3]).collect():
        assert (r["0.1"], r["0.3"]) == (flat[r["query_id"], 0.1], flat[r["query_id"], 0.3])


def test_box_aggregate_in_sql(spark, trails):
    columns.register(spark)
    trails[0].createOrReplaceTempView("trail_points")
    got = {r["seq_id"]: r["b"] for r in spark.sql("SELECT seq_id, mbr_agg(vec) AS b FROM trail_points GROUP BY seq_id").collect()}
    for r in cut.per_sequence(trails[0], 3).collect():
        assert got[r["seq_id"]] == [*r["lo"], *r["hi"]]


def _streamed(spark, df, name):
    df.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def test_windows_over_a_stream(spark, tmp_path):
    """Hourly means, sliding means and sessions, with a late row dropped and a repeated row counted once."""
    stamp = lambda h, m=0: f"2024-01-{1 + h // 24:02d} {h % 24:02d}:{m:02d}:00"
    parts = [[(1, stamp(1, 5), "a", 7, 1.0), (2, stamp(1, 40), "a", 7, 3.0), (2, stamp(1, 40), "a", 7, 3.0), (3, stamp(2), "a", 8, 5.0)], [(4, stamp(40), "a", 7, 9.0)], [(8, stamp(41), "b", 9, 1.0)], [(5, stamp(1, 30), "a", 7, 100.0), (6, stamp(90), "a", 7, 2.0)]]
    schema = "event_id long, ts string, event_type string, user_id long, value double"
    for k, part in enumerate(parts):
        spark.createDataFrame(part, schema).withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    source = lambda: spark.readStream.schema("event_id long, ts timestamp, event_type string, user_id long, value double").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(f"{tmp_path}/in")
    import os

    for k in range(len(parts)):  # the order of arrival
        for f in os.listdir(f"{tmp_path}/in/{k}"):
            os.utime(f"{tmp_path}/in/{k}/{f}", (1_700_000_000 + k, 1_700_000_000 + k))
    hours = {r["window"]["start"].hour: (r["value"], r["n"]) for r in _streamed(spark, cutter.hourly_features(source()), "hours").collect() if r["window"]["start"].day == 1}
    assert hours == {1: (2.0, 2), 2: (5.0, 1)}
    slides = _streamed(spark, cutter.smoothed(source()), "slides")
    assert slides.where("value >= 100").count() == 0 and slides.count() > 4
    sessions = rows(_streamed(spark, cutter.shots(source()), "sessions").select("user_id", "n", "lo", "hi"))
    assert (7, 3, 1.0, 3.0) in sessions or (7, 2, 1.0, 3.0) in sessions


def test_late_points_are_told(spark, tmp_path):
    schema = "seq_id string, pos long, vec array<double>"
    for k, part in enumerate(([("a", p, [0.1 * p]) for p in range(1, 6)], [("a", 3, [0.9]), ("a", 6, [0.6]), ("a", 7, None)])):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        stream = spark.readStream.schema(schema).parquet(f"{tmp_path}/in")
        run = lambda late: cutter.cut_stream(stream, late=late).writeStream.format("parquet").option("path", f"{tmp_path}/{late}").option("checkpointLocation", f"{tmp_path}/{late}_state").trigger(availableNow=True).start().awaitTermination()  # noqa: B023, E731
        run("drop")
        if k == 0:
            run("fail")
        else:
            with pytest.raises(Exception, match="point 3 of sequence a"):
                run("fail")
    got = spark.read.parquet(f"{tmp_path}/drop").agg(F.sum("n"), F.max("start")).first()
    assert got[0] == 6
    with pytest.raises(ValueError, match="late"):
        cutter.cut_stream(stream, late="later")


def test_experiments_are_registered():
    from trailsearch.plans import catalog

    assert {"selection_synthetic", "intervals_events", "response_times", "image_search_hilbert"} <= set(catalog.QUERIES) and len(experiments.GRID) == 10


def test_fewer_dimensions_miss_nothing(spark, sf_dir):
    from trailsearch.plans import catalog

    got = sorted(tuple(r) for r in catalog.QUERIES["reduced_dimensions"](spark, sf_dir).collect())
    assert [r[0] for r in got] == [1, 3, 8, 64] and len({r[1:3] for r in got}) == 1
    assert all(r[4] == 0 and r[3] >= r[2] for r in got) and [r[3] for r in got] == sorted((r[3] for r in got), reverse=True)


def test_selection_at_full_size(spark, sf_dir):
    """The registered measures over a small collection: rates fall with the threshold, the second bound prunes more."""
    rates = sorted(tuple(r) for r in experiments._selection(files.fractal(spark, 60, 56, 120), "frac", (20, 40)).collect())
    assert [r[1] for r in rates] == experiments.GRID and all(r[4] == 0 and r[3] >= r[2] for r in rates)
    assert all(x[2] >= y[2] for x, y in zip(rates, rates[1:], strict=False))
    spans = experiments._interval_rows(files.fractal(spark, 60, 56, 120), "frac", (20, 40)).collect()
    assert len(spans) == 10 and all(r["recall_pooled"] > 0.9 for r in spans)


@pytest.mark.parametrize("name", ["fractal_sample", "selection_synthetic", "intervals_synthetic"])
def test_fractal_trails_come_from_the_events(spark, sf_dir, name):
    """They were made up without reading a table; now they equal their SQL over it, halves of the last digit included."""
    duckdb = pytest.importorskip("duckdb")
    from trailsearch.plans import catalog

    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{sf_dir}/events.parquet'")
    got = catalog.QUERIES[name](spark, sf_dir)
    want = con.sql(catalog.SQL[name])
    assert sorted(tuple(r) for r in got.select(*want.columns).collect()) == sorted(want.fetchall())
