"""Registered queries: the flagship beside its reference SQL, contract shape, streaming and text round trips."""

import duckdb
import pytest

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def entry():
    import __spark_entry__

    return __spark_entry__


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def test_entry(spark, entry):
    assert entry.entry(spark).columns == ["pattern", "utility"]


def test_oracles_belong_to_queries(entry):
    assert set(entry.oracle_sql()) <= set(entry.queries()) and len(entry.queries()) > 120


NAMES = ["cells_basket", "unpromising_items", "pattern_utility_hof", "candidates_basket_log", "pending_pairs", "global_basket_log_4pct", "topk_patterns", "sequence_text_roundtrip", "stream_tumbling", "pattern_occurrences_udtf", "stream_stateful", "stream_mining", "i_step_utility", "s_step_utility", "cells_genes", "pending_pairs_held", "answers_per_threshold_clicks", "partitioner_by_column", "max_size_basket_log_1"]


@pytest.mark.parametrize("name", NAMES)
def test_same_rows_as_sql(spark, entry, duck, name):
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    cur = duck.execute(entry.oracle_sql()[name])
    at = [[x[0] for x in cur.description].index(c) for c in cols]
    want = sorted(str(tuple(r[k] for k in at)) for r in cur.fetchall())
    assert sorted(str(tuple(r)) for r in df.select(cols).collect()) == want


def test_a_sweep_tells_methods_apart_and_answers_agree(spark, entry):
    rows = entry.queries()["sweep_clicks"](spark, "/root/testdata/sf0.001").collect()
    assert len(rows) == 5 and all(r["same_answers"] for r in rows)
    assert [r["answers"] for r in rows] == sorted(r["answers"] for r in rows)
    counts = entry.queries()["candidates_per_threshold_clicks"](spark, "/root/testdata/sf0.001").collect()
    by = {(r["percent"], r["method"]): r for r in counts}
    for p in {p for p, _ in by}:
        full, basic = by[p, "full"], by[p, "basic"]
        assert full["candidates"] <= basic["candidates"] and full["tree_nodes"] <= basic["tree_nodes"] and full["answers"] == basic["answers"]


def test_recursion_is_not_held_to_the_rows_of_the_session(spark, entry, duck):
    """The session's limit counts the rows a recursive query makes; here it is far below them."""
    spark.conf.set("spark.sql.cteRecursionRowLimit", "100")
    try:
        test_same_rows_as_sql(spark, entry, duck, "sql_recursive_occurrences")
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")


@pytest.mark.parametrize("name", ["pattern_steps_udtf", "shape_synthetic1", "shape_synthetic2", "synthetic_shape", "toy_cells"])
def test_rows_come_from_given_tables(spark, entry, duck, name):
    df = entry.queries()[name](spark, SF)
    assert any(f.startswith(f"file://{SF}") for f in df.inputFiles()) or name == "pattern_steps_udtf"
    cur = duck.execute(entry.oracle_sql()[name])
    cols = sorted(x[0] for x in cur.description)
    at = [[x[0] for x in cur.description].index(c) for c in cols]
    plain = lambda rows: sorted(str(tuple(round(v, 6) if isinstance(v, float) else v for v in r)) for r in rows)
    want = plain(tuple(r[k] for k in at) for r in cur.fetchall())
    got = plain(tuple(r) for r in df.select(cols).collect())
    assert sorted(df.columns) == cols and got == want and got
    assert name.startswith(("shape", "synthetic")) or len(got) > 1000


def test_late_rows_of_a_day_that_only_the_latest_event_closes(spark, entry, tmp_path):
    """The latest event is the only one that passes the end of the second day by more than the watermark's hour."""
    at = [(1, "2024-01-01 10:00:00"), (2, "2024-01-01 12:00:00"), (3, "2024-01-02 09:00:00"), (4, "2024-01-02 22:00:00"), (5, "2024-01-03 02:00:00"), (10, "2024-01-01 11:00:00"), (20, "2024-01-02 23:30:00")]
    con = duckdb.connect()
    values = ", ".join(f"({i}, TIMESTAMP '{t}', 1, 'click', 1.0, '{{}}')" for i, t in at)
    con.sql(f"COPY (SELECT CAST(a AS BIGINT) AS event_id, b AS ts, CAST(c AS BIGINT) AS user_id, d AS event_type, CAST(e AS DOUBLE) AS value, f AS props FROM (VALUES {values}) t(a, b, c, d, e, f)) TO '{tmp_path}/events.parquet'")
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    got = sorted(map(tuple, entry.queries()["stream_late_rows"](spark, str(tmp_path)).select("day", "n").collect()))
    assert got == sorted(con.execute(entry.oracle_sql()["stream_late_rows"]).fetchall()) and len(got) == 2
