"""Queries that once made up their rows: they read a given table now, and all of it."""

import duckdb
import pytest

from tally.queries import ORACLES, QUERIES

NAMES = [
    "cfg_fingerprint_bits",
    "codec_encode",
    "codec_encode_zero",
    "codec_roundtrip",
    "codec_slots",
    "codec_worked_example",
    "space_cms",
    "space_crossover",
    "space_overestimate",
    "space_table",
    "sql_decode_runs",
    "sql_encode_count",
]


@pytest.mark.parametrize("name", NAMES)
def test_reads_a_given_table(spark, data, tmp_path, name):
    c = duckdb.connect()
    for t in ("orders", "lineitem"):
        spark.read.parquet(f"{data}/{t}.parquet").filter(f"{t[0]}_orderkey < 700").coalesce(1).write.parquet(f"{tmp_path}/{t}.parquet")
    answers = []
    for d, files in ((data, ""), (str(tmp_path), "/*.parquet")):
        for t in ("orders", "lineitem"):
            c.execute(f"CREATE OR REPLACE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet{files}'")
        got, want = QUERIES[name](spark, d).toArrow(), c.sql(ORACLES[name]).to_arrow_table()
        names = sorted(want.column_names)
        assert sorted(got.column_names) == names
        shown = [sorted(zip(*(map(str, x.column(n).to_pylist()) for n in names), strict=True)) for x in (got, want)]
        assert shown[0] == shown[1]
        answers.append(shown[0])
    assert answers[0] != answers[1]
