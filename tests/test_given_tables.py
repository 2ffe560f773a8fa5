"""Queries that used to make their data up read it from a given table."""

from collections import Counter

import pytest

import __spark_entry__ as entry

duckdb = pytest.importorskip("duckdb")


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("tables"))
    parts = [(3, "Large Ring", "SMALL"), (4, "blue bolt", "STANDARD"), (5, "large ring", "SMALL"), (7, "red ring", None), (8, None, None), (12, "small old gear", "ECONOMY")]
    spark.createDataFrame(parts, "p_partkey long, p_name string, p_type string").write.parquet(f"{d}/part.parquet")
    spark.createDataFrame([(1, 0, "a b c"), (1, 1, "x " * 60), (2, 0, None), (2, 1, "a, b, c")], "conv_id long, turn int, text string").write.parquet(f"{d}/conversations.parquet")
    return d


@pytest.mark.parametrize(("name", "table"), [("brute_force_example", "part"), ("fn_bounds", "conversations")])
def test_as_sql_says(spark, folder, name, table):
    with duckdb.connect() as c:
        c.sql(f"CREATE VIEW {table} AS SELECT * FROM '{folder}/{table}.parquet/*.parquet'")
        want = c.sql(entry.oracle_sql()[name]).fetchall()
    got = entry.queries()[name](spark, folder)
    assert Counter(map(tuple, got.collect())) == Counter(want) and want


def test_case_study_and_two_sides(spark, folder):
    rows = {r.pair: r for r in entry.queries()["case_study"](spark, folder).collect()}
    assert set(rows) == {3, 4, 7, 12}
    assert rows[3].rule == 1 and rows[3].plain < 1 and rows[12].rule == 1
    assert rows[4].plain < rows[4].fuzzy < 1 and rows[4].rule == rows[4].plain
    two = {(r.entity_id, r.span_id): r for r in entry.queries()["two_sided_demo"](spark, folder).collect()}
    assert set(two) == {(a, b) for a in (3, 7) for b in (3, 7)} | {(4, 4), (12, 12)}
    assert two[3, 3].one_sided == two[3, 3].two_sided == 1
    assert all(r.one_sided <= r.two_sided for r in two.values())
