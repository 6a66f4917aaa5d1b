"""The quality scorer learns from every row of its table."""

import numpy as np
from pyspark.sql import functions as F

from tally.llm import quality

DOCS = "doc_id bigint, text string"
GOOD = "The quick brown foxes walked along the river and then they went home to sleep. " * 3


def test_rows_beyond_the_first_6000_ids_by_hash_are_learnt_from(spark):
    ids = [r.id for r in spark.range(6100).orderBy(F.xxhash64("id")).collect()]
    other = "Several old bridges cross this valley, where farmers keep sheep and grow barley in summer. " * 3
    docs = spark.createDataFrame([(i, GOOD if k < 6000 else other) for k, i in enumerate(ids)], DOCS)
    got = quality.score_quality(docs).groupBy("text", (F.col("weak_good") > 0.5).alias("weak"), "quality_good").count().collect()
    assert sorted(map(tuple, got)) == [(other, True, True, 100), (GOOD, True, True, 6000)]


def test_weights_are_those_of_a_plain_descent_over_all_rows(spark):
    rows = [(i, f"{GOOD} w{i} x{i % 7}" if i % 3 else f"SALE {i} !!! $$$ " * (i % 5)) for i in range(300)]
    docs = spark.createDataFrame(rows, DOCS).repartition(5)
    known, weights, cut = quality.fit(docs)
    out = quality.score_quality(docs).collect()
    x = quality.Scorer().features([r.text.encode() for r in out])
    y, n = np.array([r.weak_good for r in out]), len(out)
    w, m, b = np.zeros(1 << quality.BITS), np.zeros(1 << quality.BITS), 0.0
    for _ in range(80):
        g, total = np.zeros_like(w), 0.0
        for f, t in zip(x, y, strict=True):
            scale = max(len(f), 1) ** -0.5
            e = (1 / (1 + np.exp(-(w[f].sum() * scale + b))) - t) / n
            g[f] += e * scale
            total += e
        m = 0.9 * m + g + 1e-4 * w
        w, b = w - 2.0 * m, b - 2.0 * total
    assert np.abs(weights - np.append(w, b)).max() < 1e-4
    s, bad = sorted(r.quality_score for r in out), sum(y <= 0.5)
    assert 0 < bad < n and cut == s[bad] and all(r.quality_good == (r.quality_score >= cut) for r in out)


def test_ranked_equals_sorting(spark):
    values = [int(v) for v in np.random.default_rng(3).random(500).view(np.int64)] + [0, 1, 1, 1 << 62]
    df = spark.createDataFrame([(v,) for v in values], "v long")
    for k in (0, 1, 2, 250, len(values) - 1):
        assert quality.ranked(df, k) == sorted(values)[k]


def test_pieces_hold_all_features(spark, monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(quality, "STEP", 10)
    rows = [np.arange(n, dtype=np.uint16) + n for n in (0, 3, 0, 25, 9, 1, 0, 0, 10, 0)]
    column = pa.array([b"zz"] + [r.tobytes() for r in rows], pa.binary()).slice(1)
    parts = list(quality.pieces(column))
    assert [p[0] for p in parts] == list(np.cumsum([0] + [len(p[1]) for p in parts])[:-1]) and len(parts) > 3
    assert np.concatenate([p[1] for p in parts]).tolist() == [len(r) for r in rows]
    assert np.concatenate([p[2] for p in parts]).tolist() == np.concatenate(rows).tolist()
