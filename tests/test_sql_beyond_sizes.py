"""Queries of fixed size against their SQL on tables with more keys than that size was made for."""

import duckdb
import pytest

from tally.queries import ORACLES, QUERIES

NAMES = [
    "ablation_scan_cost",
    "bloom_bits_member",
    "bloom_build_bits",
    "bloom_epoch",
    "bloom_member",
    "bloom_union",
    "buffered_bloom_pages",
    "cascade_count",
    "cbf_build",
    "cbf_count",
    "cbf_delete",
]


@pytest.fixture(scope="module")
def large(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("beyond"))
    spark.range(20_000).selectExpr("id AS o_orderkey").coalesce(1).write.parquet(f"{d}/orders.parquet")
    spark.range(9_000).selectExpr("id % 3000 AS l_partkey", "id AS l_orderkey", "CAST(1 + id % 7 AS INT) AS l_linenumber").coalesce(1).write.parquet(f"{d}/lineitem.parquet")
    return d


@pytest.mark.parametrize("name", NAMES)
def test_rows_are_those_of_the_sql(spark, large, name):
    c = duckdb.connect()
    for t in ("orders", "lineitem"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{large}/{t}.parquet/*.parquet'")
    got, want = QUERIES[name](spark, large).toArrow(), c.sql(ORACLES[name]).to_arrow_table()
    names = sorted(want.column_names)
    assert sorted(got.column_names) == names
    assert sorted(zip(*(got.column(n).to_pylist() for n in names), strict=True)) == sorted(zip(*(want.column(n).to_pylist() for n in names), strict=True))
