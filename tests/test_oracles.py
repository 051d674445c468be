"""Every registered query with SQL gives DuckDB's rows on the smallest tables; the others run."""

import os

import duckdb
import pytest

from sdsearch.keys import graphs, relational, streams

QUERIES = graphs.QUERIES | relational.QUERIES | streams.QUERIES
ORACLES = graphs.ORACLES | relational.ORACLES | streams.ORACLES


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for name in os.listdir(sf):
        con.execute(f"CREATE VIEW {name.partition('.')[0]} AS SELECT * FROM '{sf}/{name}'")
    return con


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_rows_equal_sql(spark, sf, duck, name):
    got = QUERIES[name](spark, sf)
    want = duck.execute(ORACLES[name])
    columns = [c[0] for c in want.description]
    assert sorted(columns) == sorted(got.columns)
    row = lambda r, at: tuple(repr(r[at[c]]) for c in sorted(columns))
    assert sorted(row(r, {c: c for c in columns}) for r in got.collect()) == sorted(row(r, {c: k for k, c in enumerate(columns)}) for r in want.fetchall())


@pytest.mark.parametrize("name", sorted(k for k in set(QUERIES) - set(ORACLES) if not k.startswith(("workload", "answers_q"))))
def test_rows_without_sql_exist(spark, sf, name):
    assert QUERIES[name](spark, sf).count() > 0


def test_answers_stay_within_the_filter_and_fall_with_sigma(spark, sf):
    rows = QUERIES["workload_sigma_q16"](spark, sf).collect()
    assert all(r["y_filter"] <= r["y_struct"] for r in rows)
    by = {}
    for r in rows:
        by.setdefault(r["qid"], {})[r["sigma"]] = r["y_filter"]
    assert all(s[1.0] <= s[4.0] for s in by.values())
