"""Operators that SQL can express, against DuckDB."""

import duckdb
import pytest

from phasetrace.llm import queries as llm


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in ("documents", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def rows(table):
    names = sorted(table.column_names)
    return names, sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in zip(*[table[n].to_pylist() for n in names])), key=str)


@pytest.mark.parametrize("name", sorted(llm.oracle_sql()))
def test_query(spark, sf, duck, name):
    assert rows(llm.queries()[name](spark, sf).toArrow()) == rows(duck.execute(llm.oracle_sql()[name]).to_arrow_table())
