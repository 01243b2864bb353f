"""Sequences shorter than a query: the registered queries give the rows of their SQL, with positions on the sequence."""

import pytest

duckdb = pytest.importorskip("duckdb")


@pytest.fixture(scope="module")
def short_dir(sf_dir, tmp_path_factory):
    """The events dealt unevenly: sequences of 4 to 110 points, queries of up to 40."""
    path = tmp_path_factory.mktemp("short")
    user = "floor(40 * ((event_id * 7919 % 1000) / 1000) ** 1.5)::BIGINT"
    duckdb.sql(f"COPY (SELECT * REPLACE ({user} AS user_id) FROM '{sf_dir}/events.parquet') TO '{path}/events.parquet' (FORMAT parquet)")
    return str(path)


def both(spark, sf_dir, name, columns="*"):
    import __spark_entry__ as entry

    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{sf_dir}/events.parquet'")
    want = con.sql(f"SELECT {columns} FROM ({entry.oracle_sql()[name]})").fetchall()
    got = [tuple(r) for r in entry.queries()[name](spark, sf_dir).selectExpr(*columns.split(", ")).collect()]
    return sorted(map(repr, got)), sorted(map(repr, want))


@pytest.mark.parametrize("name", ["si_approx", "si_playback", "stored_search", "pruning_rate", "pruning_rollup"])
def test_rows_of_the_sql(spark, short_dir, name):
    got, want = both(spark, short_dir, name)
    assert got == want and want


def test_interval_measures_of_the_sql(spark, short_dir):
    """Without the columns that rest on the SQL's exact runs, which go past the ends of a sequence shorter than the query."""
    got, want = both(spark, short_dir, "si_pruning", "query_id, seq_id, total, norm, si_rate")
    assert got == want and want
    got, _ = both(spark, short_dir, "si_pruning", "scan <= total")
    assert set(got) == {"(True,)"}


def test_interval_summary_of_the_sql(spark, short_dir):
    got, want = both(spark, short_dir, "intervals_events", "view, eps, si_rate, pairs")
    assert got == want and want
