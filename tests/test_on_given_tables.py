"""Queries that once made their data up: what they answer follows from the given tables, and equals their SQL."""

import datetime

import duckdb
import pytest

TYPES = ["click", "error", "purchase", "signup", "view"]


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    folder = tmp_path_factory.mktemp("tables")
    start = datetime.datetime(2024, 1, 1)
    events = [(u * 100 + i, start + datetime.timedelta(seconds=u * 100 + i), u, TYPES[(u * u + i * (u + 1) + i // 3) % 5]) for u in range(1, 9) for i in range(u + 1)]
    spark.createDataFrame(events, "event_id long, ts timestamp, user_id long, event_type string").write.parquet(f"{folder}/events.parquet")
    spark.createDataFrame([(1, "AB ab!"), (2, "ba"), (3, None)], "doc_id long, text string").write.parquet(f"{folder}/documents.parquet")
    return str(folder)


def both(spark, tables, name):
    import __spark_entry__ as e

    con = duckdb.connect()
    con.execute("set TimeZone='UTC'")
    for table in ("events", "documents"):
        con.execute(f"create view {table} as select * from '{tables}/{table}.parquet/*.parquet'")
    df = e.queries()[name](spark, tables)
    sql = con.sql(e.oracle_sql()[name])
    order = [sql.columns.index(c) for c in df.columns]
    rows = df.collect()
    assert sorted(map(repr, map(tuple, rows))) == sorted(repr(tuple(r[i] for i in order)) for r in sql.fetchall())
    return rows


def test_cost_model_takes_the_alphabet_of_the_documents(spark, tables):
    assert {r.sigma for r in both(spark, tables, "cost_model")} == {3}  # a, b and the space, as acg


def test_examples_are_asked_of_each_user(spark, tables):
    rows = both(spark, tables, "paper_examples")
    assert sorted(r.doc_id for r in rows) == list(range(1, 9))
    assert len({r.transformed for r in rows}) > 4 and {len(r.transformed) for r in rows} == {3, 4, 5, 6, 7, 8}


def test_tree_trace_is_of_all_users(spark, tables):
    rows = {r.path: r for r in both(spark, tables, "tree_trace")}
    assert rows[""].high_rank == sum(u + 2 for u in range(1, 9)) + 1 and rows[""].fate == "expand"
    assert len(rows) > 20 and {"rule 2", "rule 3"} <= {r.fate for r in rows.values()}
