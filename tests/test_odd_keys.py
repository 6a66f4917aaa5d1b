"""Queries on orders without rows or with null and repeated keys, against their SQL."""

import duckdb
import pytest

from tally.queries import ORACLES, QUERIES

KEYS = {"none": (0, "id"), "null": (50, "IF(id % 10 = 0, NULL, id)"), "repeated": (50, "id % 7")}


@pytest.mark.parametrize("keys", KEYS)
@pytest.mark.parametrize("name", ["bits_rank_vector", "bits_select_vector", "bloom_fpr"])
def test_rows_are_those_of_the_sql(spark, tmp_path, name, keys):
    rows, key = KEYS[keys]
    spark.range(rows).selectExpr(f"{key} AS o_orderkey").coalesce(1).write.parquet(f"{tmp_path}/orders.parquet")
    c = duckdb.connect()
    c.execute(f"CREATE VIEW orders AS SELECT * FROM '{tmp_path}/orders.parquet/*.parquet'")
    got, want = QUERIES[name](spark, str(tmp_path)).toArrow(), c.sql(ORACLES[name]).to_arrow_table()
    names = sorted(want.column_names)
    assert sorted(got.column_names) == names
    assert sorted(zip(*(got.column(n).to_pylist() for n in names), strict=True), key=str) == sorted(zip(*(want.column(n).to_pylist() for n in names), strict=True), key=str)
