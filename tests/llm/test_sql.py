"""The queries of the corpus operators against their SQL, at the smallest scale."""

import duckdb
import pytest

from tally.llm.queries import ORACLES, QUERIES

TABLES = "documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(data):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{data}/{t}.parquet'")
    return c


def rows(table):
    names = sorted(table.column_names)
    show = lambda v: repr(round(v, 6)) if isinstance(v, float) else repr(v)
    return names, sorted(tuple(map(show, r)) for r in zip(*(table.column(n).to_pylist() for n in names), strict=True))


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(spark, data, con, name):
    assert rows(QUERIES[name](spark, data).toArrow()) == rows(con.sql(ORACLES[name]).to_arrow_table())
