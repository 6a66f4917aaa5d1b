"""Trees and thresholds of personal data are fitted on every proposal of the table."""

import numpy as np
from pyspark.sql import functions as F

from tally.llm import pii

DOCS = "doc_id bigint, text string"


def test_proposals_beyond_the_first_50000_ids_by_hash_are_fitted_on(spark):
    texts = {0: "key ABCDEFGHIJKLMNOP", 1: "password=abc123xyz"}
    ids = [r.id for r in spark.range(50_060).orderBy(F.xxhash64("id")).collect()]
    rows = [(i, "id 123-45-6789" if k >= 50_000 else texts.get(k // 100, "nothing")) for k, i in enumerate(ids)]
    got = pii.personal_data(spark.createDataFrame(rows, DOCS)).filter("size(added) > 0").select("doc_id", "added").collect()
    assert {r.doc_id for r in got if r.added[0].kind == "ssn"} == set(ids[50_000:])
    assert {r.doc_id for r in got if r.added[0].kind == "secret"} == set(ids[100:200])


def test_all_proposals_are_counted(spark, monkeypatch):
    rng = np.random.default_rng(5)
    rows = [(None if i % 3 else i % 9, f"password={'q' * rng.integers(6, 90)} and {rng.integers(100, 999)}-12-{rng.integers(1000, 9999)}" if i % 2 else None) for i in range(400)]
    docs = spark.createDataFrame(rows, DOCS)
    plain = pii.described_docs(docs).select(F.explode("cands").alias("c")).select(F.col("c.kind").alias("kind"), F.col("c.y").alias("y"), *pii.described(F.col("c"))).toPandas()
    for most in (64, 7):
        monkeypatch.setattr(pii, "CUTS", most)
        cuts, x, kind, y, n = pii.counted(docs)
        assert 3 < max(map(len, cuts)) <= most and n.sum() == len(plain) == 400
        want = np.stack([[(c < v).sum() for v in plain[f]] for f, c in zip(pii.FEATURES, cuts, strict=True)], 1)
        count = {}
        for r in zip(plain.kind, plain.y, map(tuple, want), strict=True):
            count[r] = count.get(r, 0) + 1
        assert {(k, bool(a), tuple(b)): c for k, a, b, c in zip(kind, y, x, n, strict=True)} == count


def test_counts_stand_for_repeated_rows():
    rng = np.random.default_rng(6)
    x, y, n = rng.integers(0, 9, (80, 5)).astype(np.uint8), rng.integers(0, 2, 80).astype(float), rng.integers(1, 30, 80)
    one, many = pii.boost(x, y, n.astype(float)), pii.boost(np.repeat(x, n, 0), np.repeat(y, n), np.ones(n.sum()))
    p = [m[0] + sum(pii.value(t, x) for t in m[1]) for m in (one, many)]
    assert np.abs(p[0] - p[1]).max() < 1e-9 and np.ptp(p[0]) > 1


def test_threshold_is_the_lowest_with_the_wanted_precision():
    p, y, n = np.array([0.9, 0.8, 0.8, 0.7, 0.6]), np.array([1.0, 1, 0, 1, 0]), np.array([8.0, 1, 1, 10, 9])
    assert abs(pii.threshold(p, y, n, 0.9) - 0.65) < 1e-9 and pii.threshold(p, y, n, 0.5) == 0.5
    assert pii.threshold(p, 1 - y, n, 0.9) is None and pii.threshold(p / 2, y, n, 0.9) is None
