"""Clashing names, repeated rows, missing ids, very long texts and empty tables, for each operator."""

import hashlib

import corpus_pipeline as cp
import numpy as np
import pytest
from pyspark.sql import functions as F

from tally.llm import chat, common, jaccard_join, line_dedup, quality, toxicity, warc

DOCS = "doc_id long, text string"
LONG = " ".join(f"word{i % 977}" for i in range(120_000))


def test_line_dedup(spark):
    rows = [(1, "a shared line of text\nx"), (1, "a shared line of text\nx"), (None, "a shared line of text"), (2, "a shared line of text\n" + LONG), (3, "a shared line of text")]
    docs = spark.createDataFrame(rows, DOCS).withColumns({c: F.lit(7) for c in ("n_lines", "kept_text", "N_DROPPED", "doc", "hi", "lo", "__doc")})
    out = line_dedup.dedup_lines(docs)
    assert out.columns == ["doc_id", "text", "doc", "hi", "lo", "__doc", "kept_text", "n_lines", "n_dropped"]
    got = sorted(((r.doc_id or 0, r.n_lines, r.n_dropped, len(r.kept_text), r.doc) for r in out.collect()))
    assert got == [(0, 1, 0, 21, 7), (1, 2, 0, 23, 7), (1, 2, 0, 23, 7), (2, 2, 1, len(LONG), 7), (3, 1, 1, 0, 7)]


def test_line_filters_merge_like_sets():
    rng = np.random.default_rng(3)
    once, twice = np.zeros(line_dedup.SLICE // 8, np.uint8), np.zeros(line_dedup.SLICE // 8, np.uint8)
    count = np.zeros(line_dedup.SLICE, int)
    for n in (10, 40_000, 300, 20_000):
        at = rng.choice(line_dedup.SLICE, n, replace=False)
        bits = np.zeros(line_dedup.SLICE // 8, np.uint8)
        line_dedup.put(bits, at)
        line_dedup.join_slices(once, twice, line_dedup.cut(bits)[0], None)
        count[at] += 1
    assert (np.unpackbits(once) == (count > 0)).all() and (np.unpackbits(twice) == (count > 1)).all()
    assert line_dedup.cells_for(0, 1 << 29) == line_dedup.MIN_CELLS and line_dedup.cells_for(10**12, 1 << 29) == 1 << 29


def test_toxicity_against_a_plain_scorer(spark):
    """Scores of a fixed model against words, log-odds and the best segment computed one by one."""
    hasher = common.WordHasher(toxicity.SEPARATORS)
    odds = {"vile": 4.0, "scum": 3.0, "nice": -2.0}
    h = np.concatenate([hasher.words([w.encode()])[0] for w in odds])
    by = np.argsort(h)
    model = toxicity.ToxicityModel(h[by], np.array(list(odds.values()))[by], 1.5, 1.2, -3.0, 0.1)
    model.weights = np.array([-2.0, 1.0, 0.5, 0.25])
    rows = [(1, "you vile vile scum, be nice"), (1, "you vile vile scum, be nice"), (2, ""), (3, None), (None, "VILE"), (5, "the " * 50_000 + "vile"), (6, "a vile b c scum")]
    docs = spark.createDataFrame(rows, DOCS).withColumns({"toxic_score": F.lit(9), "toxic_passages": F.lit("x")})
    out = toxicity.score_toxicity(docs, model)
    assert out.columns == ["doc_id", "text", "toxic_score", "toxic_passages"]
    got = sorted((r.text or "", r.toxic_score) for r in out.collect())
    for text, p in got:
        s = [odds.get(w, 0.0) - 1.5 for w in text.lower().replace(",", " ").split()]
        n, seg, at = max(len(s), 1), [], 0
        while at < len(s):  # segments of these texts never join across a negative total
            run, best, end = 0.0, 0.0, at
            for j in range(at, len(s)):
                run += s[j]
                if run <= 0:
                    break
                if run > best:
                    best, end = run, j
            if best > 0:
                seg.append(best)
            at = max(end, at) + 1
        low = [x for x in seg if np.exp(-3.0 + np.log(n) - 1.2 * x) < 0.05]
        tail = -np.expm1(-np.exp(min(-3.0 + np.log(n) - 1.2 * max(seg, default=0.0), 50.0)))
        x = [min(-np.log10(max(tail, 1e-30)), 30.0) / 10, np.log1p(len(low)), np.log1p(sum(low))]
        assert p == pytest.approx(1 / (1 + np.exp(-(-2.0 + x[0] + 0.5 * x[1] + 0.25 * x[2]))), abs=1e-9), text[:40]
    labels = spark.createDataFrame([(1, 1), (6, 0)], "doc_id long, toxic int")
    assert toxicity.score_toxicity(spark.createDataFrame([], DOCS), toxicity.fit(spark.createDataFrame([], DOCS), labels)).isEmpty()


def test_quality_em_recovers_planted_accuracies():
    """Labellers of known accuracy over a planted truth: EM finds the accuracies and the share of good texts."""
    rng = np.random.default_rng(4)
    good = rng.random(40_000) < 0.8
    right = [0.9, 0.8, 0.75, 0.85]
    votes = np.stack([np.where(rng.random(len(good)) < r, good, ~good).astype(int) for r in right], 1)
    votes[rng.random(votes.shape) < 0.2] = -1
    pattern, at, c = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    post, theta, share = quality.em(pattern, c.astype(float), bad_error=0.5)
    assert abs(share - 0.8) < 0.03
    for j, r in enumerate(right):
        for k in (0, 1):
            assert abs(theta[j, k, k + 1] / (theta[j, k, 1] + theta[j, k, 2]) - r) < 0.05
    assert ((post[at.ravel()] > 0.5) == good).mean() > 0.9
    # three kinds of bad text, each seen by one labeller that seldom errs: only the bound on errors finds them
    kind = rng.choice(4, len(good), p=[0.85, 0.05, 0.05, 0.05])
    votes = np.ones((len(good), 3), int)
    for j in range(3):
        votes[(kind == j + 1) | (rng.random(len(good)) < 0.003), j] = 0
    pattern, at, c = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    assert (((quality.em(pattern, c.astype(float))[0] > 0.5)[at.ravel()]) == (kind == 0)).mean() > 0.98


def test_quality(spark):
    good = "The quick brown foxes walked along the river and then they went home to sleep. " * 3
    rows = [(i, good + str(i)) for i in range(40)] + [(100 + i, "BUY NOW!!! $$$ ### " * 10) for i in range(15)] + [(None, good), (None, None), (1, good), (200, LONG)]
    docs = spark.createDataFrame(rows, DOCS).withColumns({c: F.lit(1) for c in ("votes", "weak_good", "QUALITY_SCORE", "id", "h", "picked")})
    out = quality.score_quality(docs)
    assert out.columns == ["doc_id", "text", "id", "h", "picked", "votes", "weak_good", "quality_score", "quality_good"]
    got = out.collect()
    assert len(got) == len(rows) and all(r.quality_good == (r.doc_id < 100) for r in got if r.doc_id is not None and r.doc_id < 200)


def test_warc(spark):
    page = "page_id long, url string, html string"
    big = "é" * 3_000_000
    rows = [(None, "http://a.org/1", "same"), (5, "http://a.org/1", "same"), (5, "http://a.org/1", "same"), (7, "http://a.org/2", big), (8, "http://a.org/3", "same")]
    got = sorted(((r.page_id or 0, r.record_type, r.refers_to, r.payload_bytes) for r in warc.archive_round_trip(spark.createDataFrame(rows, page).withColumn("sha", F.lit(1))).collect()), key=repr)
    assert got == [(0, "response", None, 4), (5, "revisit", 8, 4), (5, "revisit", 8, 4), (7, "response", None, 6_000_000), (8, "response", None, 4)]


def test_chat(spark):
    kind = "conv_id long, turn long, role string, text string"
    empty = chat.read_back(chat.format_chats(spark.createDataFrame([], kind)))
    assert empty.isEmpty()
    rows = [(1, 0, "user", LONG), (1, 1, "assistant", LONG + "<|im_end|>"), (1, 1, "assistant", LONG + "<|im_end|>")]
    r = chat.read_back(chat.format_chats(spark.createDataFrame(rows, kind))).first()
    assert r.loss_text == (LONG + "<|im_end|>") * 2 and r.first_bad_turn == 2 and r.complete


def test_jaccard_join(spark):
    rows = [(1, LONG), (2, LONG + " end"), (2, LONG), (3, None), (None, LONG)]
    docs = spark.createDataFrame(rows, DOCS).withColumns({c: F.lit(1) for c in ("doc", "n", "root", "component_id")})
    got = {(r.doc_id, r.component_id) for r in jaccard_join.jaccard_classes(docs).collect() if r.doc_id}
    assert got == {(1, 1), (2, 1), (3, 3)}


def test_pipeline_stages(spark, tmp_path):
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    line = "a line that comes in several of the documents"
    rows = [(1, line + "\nalpha beta", "en", "s", 5), (1, line + "\nalpha beta", "en", "s", 5), (None, "no id here", "en", None, 1), (4, None, None, None, None), (5, line + "\n" + LONG, "en", "t", 9)]
    d = str(tmp_path)
    spark.createDataFrame([(9, "one two three four five six seven eight nine ten")], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    spark.createDataFrame([(1, 1, 0), (5, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    docs = spark.createDataFrame(rows, schema).withColumns({c: F.lit(3) for c in ("toxic_score", "n_lines", "row_hash", "component_id", "gone")})
    for name, stage in cp.STAGES:
        out = stage(spark, docs, d)
        assert stage(spark, docs.limit(0), d).count() == 0, name
        if name != "mixing":
            assert out.columns == cp.COLUMNS and out.count() == len(rows), name
    assert hashlib.md5(cp.line_dedup(spark, docs, d).filter("doc_id = 5").first().text.encode()).digest() == hashlib.md5(LONG.encode()).digest()
