"""Toxic passages by maximum-scoring segment search.

A token scores its log-odds between toxic and clean labelled texts, shrunk by a Dirichlet prior that is
proportional to the overall frequencies, minus a drift that makes clean text score negative on average. A
word without a score of its own falls back to that of its first six, five or four bytes. One
linear scan over a text finds all its maximal segments. The best segment of n clean tokens follows an
extreme-value law, P(S > s) = 1 - exp(-K n exp(-lambda s)), with lambda and K fitted on clean labelled texts
that took no part in the log-odds. Segments of small expected count are significant passages; a logistic
calibration on the same held-back texts turns the best p-value, their number and total score into a
probability.

Fitting takes at most ``max_labelled`` labelled documents (smallest hashes of their ids) and every token that
two of them hold and whose log-odds stand out (``least_z``) or that is frequent; scoring covers every text whole.

Edge cases: a null or empty text has no segment and gets the score of a text without evidence; without
labels of both kinds every score is the share of toxic labels (0.5 of none); labels without a document or
with a null are unused; of rows that share an id one is fitted on, and each is scored; a null id is never
fitted on; other columns pass through untouched, but input columns named toxic_score or toxic_passages are
replaced by the results; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from tally.llm.common import WordHasher, steps, stored

#: All ASCII but letters and digits separates tokens.
SEPARATORS = bytes(b for b in range(128) if not chr(b).isalnum())
#: Bytes of the word beginnings that unknown words fall back to, in this order.
HEADS = (6, 5, 4)
PASSAGES = "array<struct<first_word:int,last_word:int,score:double,expected:double>>"


def maximal_segments(score: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (first, last, score) of one text, in order, in time linear in its length.

    Each positive token opens a segment that keeps the running totals before and after it. Looking back for
    the latest kept segment with a smaller left total decides whether the two join.
    """
    total = np.concatenate(([0.0], np.cumsum(score)))
    kept: list[list] = []  # first, last, left total, right total, index of the latest kept one with a smaller left total
    for i in np.flatnonzero(score > 0).tolist():
        seg = [i, i, total[i], total[i + 1], -1]
        while True:
            j = len(kept) - 1
            while j >= 0 and kept[j][2] >= seg[2]:
                j = kept[j][4]
            if j < 0 or kept[j][3] >= seg[3]:
                seg[4] = j
                kept.append(seg)
                break
            seg = [kept[j][0], seg[1], kept[j][2], seg[3], -1]
            del kept[j:]
    return [(a, b, r - left) for a, b, left, r, _ in kept]


class ToxicityModel:
    """Token scores, the extreme-value law, and the calibration; small enough to send to every executor."""

    def __init__(self, hashes, scores, drift, lam, log_k, base):
        self.hashes, self.scores, self.drift, self.lam, self.log_k = hashes, scores, drift, lam, log_k
        self.base, self.weights = base, None

    def token_scores(self, hasher: WordHasher, texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray]:
        """Scores of all words, and the offsets of the texts into them."""
        words, at, *heads = hasher.words([t or b"" for t in texts], HEADS)
        out = np.zeros(len(words))
        if len(self.hashes):
            left = np.arange(len(words))
            for tokens in (words, *heads):
                tokens = tokens[left]
                p = np.minimum(np.searchsorted(self.hashes, tokens), len(self.hashes) - 1)
                hit = self.hashes[p] == tokens
                out[left[hit]] = self.scores[p[hit]]
                left = left[~hit]
        return out - self.drift, at

    def passages(self, score: np.ndarray, least: float = 0.05) -> list[tuple[int, int, float, float]]:
        """Segments that clean text of this length would show less than ``least`` times."""
        return self.significant(maximal_segments(score), max(len(score), 1), least)

    def significant(self, segments: list[tuple[int, int, float]], n: int, least: float = 0.05) -> list[tuple[int, int, float, float]]:
        return [(a, b, s, e) for a, b, s in segments if (e := float(np.exp(min(50.0, self.log_k + np.log(n) - self.lam * s)))) < least]

    def evidence(self, score: np.ndarray) -> tuple[list[float], list[tuple]]:
        n, segments = max(len(score), 1), maximal_segments(score)
        found = self.significant(segments, n)
        best = max((s for _, _, s in segments), default=0.0)
        log_e = self.log_k + np.log(n) - self.lam * best
        p = -np.expm1(-np.exp(min(log_e, 50.0)))
        return [min(-np.log10(max(p, 1e-30)), 30.0) / 10, np.log1p(len(found)), np.log1p(sum(x[2] for x in found))], found

    def probability(self, x: list[float]) -> float:
        if self.weights is None:
            return self.base
        return float(1 / (1 + np.exp(-np.clip(self.weights[0] + np.dot(self.weights[1:], x), -35, 35))))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 60) -> np.ndarray:
    """Ridge logistic regression by Newton steps, intercept first."""
    a = np.column_stack([np.ones(len(x)), x])
    w = np.zeros(a.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -35, 35)))
        g = a.T @ (p - y) + ridge * np.r_[0, w[1:]]
        h = (a * (p * (1 - p))[:, None]).T @ a + np.diag(np.r_[1e-9, np.full(len(w) - 1, ridge)])
        step = np.linalg.solve(h, g)
        w = w - np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(docs: DataFrame, labels: DataFrame, max_labelled: int = 20_000, prior: float = 4.0, drift: float = 1.5, least_z: float = 1.0) -> ToxicityModel:
    """Learn from labels(doc_id, toxic); the caller withholds what must not be seen."""
    spark = docs.sparkSession
    picked = labels.filter("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled)
    text = docs.select(F.col("doc_id").cast("long"), "text").join(F.broadcast(picked), "doc_id")
    text = text.groupBy("doc_id", "toxic").agg(F.min(F.struct(F.xxhash64("text").alias("h"), "text"))["text"].alias("text"))
    text = text.select("doc_id", "text", F.col("toxic").cast("int").alias("toxic"), (F.pmod(F.xxhash64("doc_id", F.lit(1)), F.lit(3)) > 0).alias("learn"))
    sample = stored(text, "toxicity-sample")
    n = {(r.learn, r.toxic): r["count"] for r in sample.groupBy("learn", "toxic").count().collect()}
    bad, all_ = n.get((True, 1), 0) + n.get((False, 1), 0), sum(n.values())
    if not bad or bad == all_:
        return ToxicityModel(np.zeros(0, np.uint64), np.zeros(0), drift, 1.0, 0.0, bad / all_ if all_ else 0.5)

    def tokens(batches):
        hasher = WordHasher(SEPARATORS)
        for batch in batches:
            flags = batch.column(1).to_pylist()
            texts = batch.column(0).cast(pa.large_binary()).to_pylist()
            words, at, *heads = hasher.words([t or b"" for t in texts], HEADS)
            # each token counts once a text
            kept = [np.unique(np.concatenate([h[at[i] : at[i + 1]] for h in (words, *heads)])) for i in range(len(texts))]
            y = np.repeat(np.array(flags, np.int64), [len(x) for x in kept])
            token, inv = np.unique(np.concatenate(kept), return_inverse=True)
            c1 = np.bincount(inv, weights=y, minlength=len(token)).astype(np.int64)
            c = np.bincount(inv, minlength=len(token))
            yield pa.RecordBatch.from_arrays([pa.array(token.view(np.int64)), pa.array(c1), pa.array(c - c1)], names=["token", "bad", "good"])

    # tokens seen once tell nothing that the prior does not
    part = sample.filter("learn").select("text", "toxic").mapInArrow(tokens, "token long, bad long, good long").groupBy("token").agg(F.sum("bad").alias("bad"), F.sum("good").alias("good"))
    part = stored(part, "toxicity-tokens")
    share = bad / all_
    a1, a0 = F.col("bad") + prior * share, F.col("good") + prior * (1 - share)
    odds = F.log(a1 / a0) - float(np.log(share / (1 - share)))
    z = odds / F.sqrt(1 / a1 + 1 / a0)
    top = part.filter("bad + good >= 2").select("token", odds.alias("odds"), z.alias("z"), (F.col("bad") + F.col("good")).alias("n")).filter(f"abs(z) > {least_z} or n >= 20").toArrow()
    token, score = top.column("token").to_numpy().view(np.uint64), np.clip(top.column("odds").to_numpy(), -4, 6)
    by = np.argsort(token)
    model = ToxicityModel(token[by], score[by], drift, 1.0, 0.0, bad / all_)

    def measured(batches):
        hasher = WordHasher(SEPARATORS)
        for ids, texts in steps(batches):
            s, at = model.token_scores(hasher, texts)
            best = [max((x[2] for x in maximal_segments(s[at[i] : at[i + 1]])), default=0.0) for i in range(len(ids))]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(np.diff(at), pa.int64()), pa.array(best, pa.float64())], names=["doc_id", "n", "best"])

    held = sample.filter("not learn")
    clean = held.filter("toxic = 0").select("doc_id", "text").mapInArrow(measured, "doc_id long, n long, best double").toArrow()
    nn, ss = clean.column("n").to_numpy(), clean.column("best").to_numpy()
    ok = (nn > 0) & (ss < (np.quantile(ss, 0.99) + 1e-9 if len(ss) else 0))
    if ok.sum() > 10:  # moments of s - ln(n)/lambda under the law
        lam = 1.0
        for _ in range(50):
            lam = float(np.clip(np.pi / np.sqrt(6) / max(np.std(ss[ok] - np.log(nn[ok]) / lam), 1e-3), 0.2, 3.0))
        model.lam, model.log_k = lam, float(lam * np.mean(ss[ok]) - np.mean(np.log(nn[ok])) - 0.5772)

    def facts(batches):
        hasher = WordHasher(SEPARATORS)
        for batch in batches:
            y = batch.column(0).to_pylist()
            s, at = model.token_scores(hasher, batch.column(1).cast(pa.large_binary()).to_pylist())
            x = [model.evidence(s[at[i] : at[i + 1]])[0] for i in range(len(y))]
            yield pa.RecordBatch.from_arrays([pa.array(y, pa.int32()), *(pa.array([float(v[j]) for v in x], pa.float64()) for j in range(3))], names=["y", "x0", "x1", "x2"])

    f = held.select("toxic", "text").mapInArrow(facts, "y int, x0 double, x1 double, x2 double").toPandas()
    if f.y.nunique() == 2:
        model.weights = logistic(f[["x0", "x1", "x2"]].to_numpy(), f.y.to_numpy())
        if (model.weights[1:] < 0).any():  # evidence never speaks for clean: keep the p-value alone
            w = logistic(f[["x0"]].to_numpy(), f.y.to_numpy())
            model.weights = np.array([w[0], w[1], 0.0, 0.0])
    return model


def score_toxicity(docs: DataFrame, model: ToxicityModel, text_col: str = "text") -> DataFrame:
    """docs with toxic_score (0 to 1) and toxic_passages (word positions from 0) added."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    docs = docs.drop("toxic_score", "toxic_passages")
    schema = docs.select("*").schema.add("toxic_score", "double").add("toxic_passages", StructType.fromDDL(f"p {PASSAGES}")["p"].dataType)
    at_col = docs.columns.index(text_col)
    kind = pa.list_(pa.struct([("first_word", pa.int32()), ("last_word", pa.int32()), ("score", pa.float64()), ("expected", pa.float64())]))

    def scored(batches):
        hasher, m = WordHasher(SEPARATORS), sent.value
        for batch in batches:
            done = 0
            for _, texts in steps([batch], at_col, at_col):
                s, at = m.token_scores(hasher, texts)
                got = [m.evidence(s[at[i] : at[i + 1]]) for i in range(len(texts))]
                spans = [[{"first_word": a, "last_word": b, "score": v, "expected": e} for a, b, v, e in g[1]] for g in got]
                part = batch.slice(done, len(texts))
                done += len(texts)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array([m.probability(g[0]) for g in got], pa.float64()), pa.array(spans, kind)], names=schema.names)

    return docs.mapInArrow(scored, schema)
