"""The pipeline on a small corpus with planted cases, and the registry."""

import random

import pytest
from pyspark.sql import functions as F

from .conftest import prose

pipeline = pytest.importorskip("corpus_pipeline")


def test_stages(spark, tmp_path):
    rnd = random.Random(21)
    rows = [(i, prose(rnd, rnd.randint(60, 150), "ae" if i % 2 else "iou")) for i in range(60)]
    item, passage = prose(rnd, 30, "ae"), prose(rnd, 60, "ae")
    near = rows[3][1].split()
    near[5] = "nova"
    rows += [(100, rows[2][1]), (101, " ".join(near)), (102, prose(rnd, 50, "ae") + " " + item + " " + prose(rnd, 40, "ae")), (103, "12 34"), (104, None), (105, ""), (None, rows[0][1])]
    rows += [(200, prose(rnd, 100, "ae") + " " + passage), (201, passage + " " + prose(rnd, 100, "ae"))]
    lang = {i: "xx" if "i" not in (t or "") else "yy" for i, t in rows}
    table = [(i, t, lang[i], "s", len(t or ""), 1, "b") for i, t in rows]
    schema = "doc_id long, text string, lang string, source string, n_chars long, score long, n_removed string"
    spark.createDataFrame(table, schema).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(0, item)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns, ids = docs.columns, {}
    for k, (name, stage) in enumerate(pipeline.STAGES):
        stage(spark, docs, str(tmp_path)).write.parquet(f"{tmp_path}/stage{k}")
        docs = spark.read.parquet(f"{tmp_path}/stage{k}")
        assert k == len(pipeline.STAGES) - 1 or docs.columns == columns
        ids[name] = {r["doc_id"] for r in docs.select("doc_id").collect()}
    clean = set(range(60))
    assert ids["language_id"] == clean | {100, 101, 102, 200, 201}
    assert ids["near_duplicates"] == clean | {102, 200, 201}
    assert ids["suffix_dedup"] == ids["near_duplicates"] and ids["decontamination"] == clean | {200, 201} == ids["bpe_encoding"]
    cut = spark.read.parquet(f"{tmp_path}/stage2").where("doc_id = 201").first()
    assert passage[:100] not in cut["text"] and cut["n_chars"] == len(cut["text"])
    got = pipeline.run(spark, str(tmp_path))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, docs.collect()))


def test_empty_tables(spark, tmp_path):
    none = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    none.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert pipeline.run(spark, str(tmp_path)).count() == 0


def test_registry():
    import __spark_entry__

    names = [n for n in __spark_entry__.queries() if n.startswith("op")]
    assert sorted(int(n[2:].split("_")[0]) for n in names) == list(range(1, 11)) and "pipeline" in __spark_entry__.queries()
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
    assert F is not None


def test_rows_that_share_an_id(spark):
    """Same id and text: one row stays, always the same; same id, other text: a document of its own."""
    from trailsearch.llm import neardup

    rnd = random.Random(5)
    a, b, c = (prose(rnd, 40) for _ in range(3))
    rows = [(1, a, "x"), (2, b, "x"), (2, a, "y"), (2, b, "w"), (3, c, None), (3, c, None), (4, None, "n"), (4, None, "m"), (5, "", "e")]
    want = {(1, a, "x"), (2, b, "w"), (3, c, None), (4, None, "m"), (5, "", "e")}
    for order in (rows, rows[::-1]):
        got = [tuple(r) for r in neardup.one_of_each_class(spark.createDataFrame(order, "doc_id long, text string, node string").repartition(3)).collect()]
        assert len(got) == len(want) and set(got) == want
