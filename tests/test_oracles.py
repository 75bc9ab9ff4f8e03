"""Every query that SQL can express against DuckDB on the smallest tables."""

import duckdb
import pytest

from phasetrace.plans.oracles import ORACLES
from phasetrace.plans.queries import QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def rows(table):
    names = sorted(table.column_names)
    tidy = lambda v: round(float(v), 6) if isinstance(v, float) or type(v).__name__ == "Decimal" else v
    return names, sorted((tuple(map(tidy, r)) for r in zip(*[table[n].to_pylist() for n in names])), key=str)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query(spark, sf, duck, name):
    assert rows(QUERIES[name](spark, sf).toArrow()) == rows(duck.execute(ORACLES[name]).to_arrow_table())


def test_every_oracle_has_a_query():
    assert set(ORACLES) <= set(QUERIES)
