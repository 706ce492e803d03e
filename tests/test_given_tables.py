"""Queries on given tables, on rows of their own."""

import datetime

import __spark_entry__ as entry


def test_frames_round_seconds_as_sql_does(spark, tmp_path):
    import duckdb

    at = datetime.datetime(2024, 1, 1)
    half = [0.4, 86400.6, 1.5, 86402.0, 2.5, 86403.4, 86402.5, 0.5]
    rows = [(i, at + datetime.timedelta(seconds=x), i % 2, "view", 1.0, "{}") for i, x in enumerate(half)]
    path = f"{tmp_path}/events.parquet"
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string").write.parquet(path)
    c = duckdb.connect()
    c.sql(f"CREATE VIEW events AS SELECT * FROM read_parquet('{path}/*.parquet')")
    want = sorted(c.sql(entry.oracle_sql()["o_frames"]).fetchall())
    assert sorted(map(tuple, entry.queries()["o_frames"](spark, str(tmp_path)).collect())) == want


def test_queries_read_a_given_table(spark, tmp_path):
    """They made their rows up."""
    parts = [(1, "slate lace", "SMALL TIN"), (2, "", "PROMO"), (3, None, None), (4, "blush azure thistle", "SMALL BRASS")]
    spark.createDataFrame(parts, "p_partkey long, p_name string, p_type string").write.parquet(f"{tmp_path}/part.parquet")
    run = lambda name: sorted(map(tuple, entry.queries()[name](spark, str(tmp_path)).collect()))
    assert run("kt_default_tau") == [(1, 10, 0.5**10), (2, 0, 1.0), (3, None, None), (4, 19, 0.5**19)]
    cells = run("d_table")
    assert len(cells) == 24 + 4 + 1 + 24 and (1, 2, 1, 1) in cells and (3, 0, 0, 0) in cells
    assert [r[0] for r in run("e_example1")] == [1, 2, 3, 4]
    assert [r[0] for r in run("e_separation")] == [1, 4]
