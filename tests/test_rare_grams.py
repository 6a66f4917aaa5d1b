"""Rare grams by document, with repeated ids and labels, against the SQL."""

import duckdb

from tally.queries import ORACLES, QUERIES


def test_rare_grams_of_odd_rows_without_asking_grams_back(spark, tmp_path):
    docs = [(1, "a shared sentence of some length, and a tail of its own"), (2, "a shared sentence of some length, and no more"), (2, "another row of the same document, told once only"), (3, None), (4, "short"), (5, "z" * 40), (None, "a text without an id, of some length at least")]
    labels = [(1, 1, 0), (2, 0, 0), (2, 0, 1), (2, 1, 0), (3, 1, 0), (4, 1, 0), (5, None, 0), (9, 1, 1), (None, 1, 1)]
    spark.createDataFrame(docs, "doc_id bigint, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int").coalesce(1).write.parquet(f"{tmp_path}/labels.parquet")
    c = duckdb.connect()
    for t in ("documents", "labels"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet/*.parquet'")
    df = QUERIES["w16_rare_gram_docs"](spark, str(tmp_path))
    names = ["doc_id", "quality", "n_grams", "rare"]
    shown = lambda x: sorted(zip(*(map(str, x.column(n).to_pylist()) for n in names), strict=True))
    assert shown(df.toArrow()) == shown(c.sql(ORACLES["w16_rare_gram_docs"]).to_arrow_table())
    # grams are made in one place of the plan only
    assert df._jdf.queryExecution().optimizedPlan().toString().count("AS gram#") + df._jdf.queryExecution().optimizedPlan().toString().count("[gram#") <= 1
