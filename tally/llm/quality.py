"""Quality scores from weak labels.

Heuristic labellers vote good, bad or abstain on every text. Expectation-maximisation over the counts of vote
patterns (a table of 3^labellers rows at most) estimates each labeller's accuracy and the share of good
texts; every pattern gets a posterior. A linear scorer over hashed words and word shapes then learns the
posteriors of all rows and scores every text whole. A text counts as good from the score on that as many texts
reach as have a posterior above one half, so the share of bad texts follows the estimate and not the middle of
the scale.

Learning reads the whole table: one pass stores each text's votes and features (two bytes a distinct feature), and
each round of the descent sums the gradient over them, in ``SUMS`` tasks at most, so that the driver holds that many
vectors of weights and nothing that grows with the rows. The cut is an exact order statistic of all scores.

Edge cases: a null or empty text gets the votes of an empty one (too short, nothing else); rows may repeat, and
each is learnt from, whatever its id; where all votes are alike the scorer is constant; other columns pass through
untouched, but input columns named votes, weak_good, quality_score or quality_good are replaced by the results; an
empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tally.llm.common import WordHasher, steps, stored

BITS = 16
#: Partial sums of a gradient that reach the driver at most, 0.5 MB each.
SUMS = 64
#: Features that one vectorised step of a gradient holds (a row of more is a step of its own).
STEP = 1 << 18


def votes(text: Column) -> dict[str, Column]:
    """Labellers by name: 1 good, 0 bad, null abstains."""
    t = F.coalesce(text, F.lit(""))
    w = F.array_remove(F.split(t, r"\s+"), "")
    n = F.size(w)
    chars = F.greatest(F.length(t), F.lit(1))
    count = lambda cls: F.length(t) - F.length(F.regexp_replace(t, cls, ""))
    lines = F.size(F.split(t, "\n"))
    return {
        "length": F.when(n < 15, 0).when(n > 60, 1),
        "symbols": F.when(count(r"[#*$%&{}<>|~^=_@\\]") > 0.04 * chars, 0).when(count(r"[#*$%&{}<>|~^=_@\\]") < 0.005 * chars, 1),
        "shouting": F.when(count("[A-Z]") > 0.3 * chars, 0).when(count("[A-Z]") < 0.08 * chars, 1),
        "exclaiming": F.when(count("!") > 0.02 * chars, 0),
        "repetition": F.when(F.size(F.array_distinct(w)) < 0.25 * n, 0).when(F.size(F.array_distinct(w)) > 0.4 * n, 1),
        "word_size": F.when((chars > 12 * n) | (chars < 3 * n), 0).when(chars.between(4 * n, 9 * n), 1),
        "sentences": F.when(count(r"[.!?]") * 60 < n, 0).when(count(r"[.!?]") * 25 > n, 1),
        "lines": F.when(lines * 3 > n, 0),
    }


def em(patterns: np.ndarray, counts: np.ndarray, rounds: int = 200, bad_error: float = 0.005, missed: float = 0.02) -> tuple[np.ndarray, np.ndarray, float]:
    """Posterior of good for each pattern (rows of -1 abstain, 0, 1), P(vote | class) per labeller, and the share of good.

    bad_error: the most often that a labeller may call a good text bad. Votes alone do not tell a kind of bad text
    that one labeller alone sees from errors of that labeller; this bound does.
    missed: the most often that a text is bad although some labeller calls it good and none bad.
    """
    k = patterns.shape[1]
    # a bad vote is rarer and says more: start from "any bad vote"
    post = np.where((patterns == 0).any(1), 0.2, 0.9)
    least = np.where((patterns == 0).any(1) | (patterns < 0).all(1), 0.0, 1 - missed)
    theta = np.zeros((k, 2, 3))
    share = 0.5
    for _ in range(rounds):
        w = np.stack([counts * (1 - post), counts * post])
        share = float(np.clip(w[1].sum() / max(counts.sum(), 1), 1e-3, 1 - 1e-3))
        for v in (-1, 0, 1):
            theta[:, :, v + 1] = (w @ (patterns == v) + 1.0).T
        theta /= theta.sum(2, keepdims=True)
        other = theta[:, 1, [0, 2]] / theta[:, 1, [0, 2]].sum(1, keepdims=True)
        theta[:, 1, 1] = np.minimum(theta[:, 1, 1], bad_error)
        theta[:, 1, [0, 2]] = other * (1 - theta[:, 1, [1]])
        logit = np.log(share) - np.log(1 - share) + sum(np.log(theta[j, 1, patterns[:, j] + 1]) - np.log(theta[j, 0, patterns[:, j] + 1]) for j in range(k))
        new = np.maximum(1 / (1 + np.exp(-np.clip(logit, -30, 30))), least)
        if np.abs(new - post).max() < 1e-9:
            break
        post = new
    return post, theta, share


def voted(docs: DataFrame, text_col: str) -> DataFrame:
    sign = [F.when(v == 1, "+").when(v == 0, "-").otherwise("0") for v in votes(F.col(text_col)).values()]
    return docs.withColumn("votes", F.concat(*sign))


def posteriors(patterns: list[str], counts: list[int]) -> np.ndarray:
    """The posterior of good of each vote pattern, from the counts of all."""
    p = np.array([["-0+".index(c) for c in v] for v in patterns]) - 1
    p = np.where(p == -1, 9, p)  # '-' is bad
    p = np.where(p == 0, -1, np.where(p == 9, 0, 1))
    return em(p, np.array(counts, float))[0]


def weak_labels(docs: DataFrame, known: DataFrame | None, text_col: str = "text") -> DataFrame:
    """docs with votes (string, one of +-0 a labeller) and weak_good (posterior) added."""
    rows = voted(docs, text_col)
    return rows.withColumn("weak_good", F.lit(0.5)) if known is None else rows.join(F.broadcast(known), "votes").select(*rows.columns, "weak_good")


class Scorer:
    """Hashed linear scorer: words by their first and all bytes, and their shapes."""

    def __init__(self):
        kind = np.arange(256)
        # 1 stands for any capital: 65 itself would count as a small letter
        kind[97:123], kind[65:91], kind[48:58], kind[128:] = 97, 1, 48, 97
        self.words = WordHasher()
        self.shapes = WordHasher(seed=5, classes=kind)

    def features(self, texts: list[bytes | None]) -> list[np.ndarray]:
        texts = [t or b"" for t in texts]
        w, at = self.words.words(texts)
        s, _, s2 = self.shapes.words(texts, (2,))
        every = [(x >> np.uint64(64 - BITS)).astype(np.uint16) for x in (w, s, s2)]
        return [np.unique(np.concatenate([x[at[i] : at[i + 1]] for x in every])) for i in range(len(texts))]


def featured(batches):
    """(votes, distinct features as bytes) of rows (text, votes)."""
    s = Scorer()
    for batch in batches:
        for votes_, texts in steps([batch], 1, 0):
            yield pa.RecordBatch.from_arrays([pa.array(votes_, pa.string()), pa.array([f.tobytes() for f in s.features(texts)], pa.binary())], names=["votes", "f"])


def pieces(column: pa.Array):
    """(first row, sizes, features) of consecutive rows of a column of features, cut so that a step stays small."""
    column = column.cast(pa.large_binary())
    at = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    first = 0
    while first < len(column):
        end = max(first + 1, int(np.searchsorted(at, at[first] + 2 * STEP, "right")) - 1)
        sizes = np.diff(at[first : end + 1]) // 2
        n = int(sizes.sum())
        yield first, sizes, np.frombuffer(column.buffers()[2], np.uint16, n, int(at[first])) if n else np.zeros(0, np.uint16)
        first = end


def gradient(batches, w: np.ndarray, known: pa.Array, labels: np.ndarray) -> np.ndarray:
    """The sum over rows (votes, f) of the logistic loss's gradient at w (2^BITS weights, then the intercept)."""
    total = np.zeros(len(w))
    for batch in batches:
        y = labels[pc.index_in(batch.column(0), value_set=known).to_numpy()]
        for first, sizes, x in pieces(batch.column(1)):
            k, scale = len(sizes), 1 / np.sqrt(np.maximum(sizes, 1))
            z = np.bincount(np.repeat(np.arange(k), sizes), w[x], k) * scale + w[-1]
            g = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - y[first : first + k]
            total[:-1] += np.bincount(x, np.repeat(g * scale, sizes), len(w) - 1)
            total[-1] += g.sum()
    return total


def train(rows: DataFrame, known: list[str], labels: np.ndarray, n: int, rounds: int = 80, rate: float = 2.0, ridge: float = 1e-4) -> np.ndarray:
    """Weights (2^BITS, then the intercept) by full-batch logistic descent with momentum over all n rows (votes, f)."""
    sc = rows.sparkSession.sparkContext
    parts = rows.select("votes", "f").coalesce(max(1, min(sc.defaultParallelism, SUMS)))
    w, m, patterns = np.zeros((1 << BITS) + 1), np.zeros(1 << BITS), pa.array(known, pa.string())
    for _ in range(rounds):
        sent = sc.broadcast(w)

        def partial(batches, sent=sent):
            yield pa.RecordBatch.from_arrays([pa.array([gradient(batches, sent.value, patterns, labels).tobytes()], pa.binary())], names=["g"])

        g = sum(np.frombuffer(x, float) for x in parts.mapInArrow(partial, "g binary").toArrow().column(0).to_pylist()) / n
        sent.destroy()
        m = 0.9 * m + g[:-1] + ridge * w[:-1]
        w = np.append(w[:-1] - rate * m, w[-1] - rate * g[-1])
    return w


def scores(rows: list[np.ndarray], w: np.ndarray) -> np.ndarray:
    z = np.array([float(w[f].sum() / np.sqrt(max(len(f), 1)) + w[-1]) for f in rows])
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def ranked(rows: DataFrame, k: int) -> int:
    """The k-th smallest (from 0) of the column v of longs, none negative, by counts of 16 bits at a time."""
    high = 0
    for shift in (48, 32, 16, 0):
        inside = rows.filter(F.shiftright("v", min(shift + 16, 63)) == high) if shift < 48 else rows
        for v, n in sorted(inside.groupBy(F.shiftright("v", shift).alias("p")).count().collect()):
            if k < n:
                break
            k -= n
        high = v
    return high


def fit(docs: DataFrame, text_col: str = "text") -> tuple[DataFrame | None, np.ndarray, float]:
    """The posteriors (votes, weak_good) of vote patterns, the weights and the least score of a good text, from all rows."""
    spark = docs.sparkSession
    rows = stored(voted(docs.select(F.col(text_col).alias("text")), "text").mapInArrow(featured, "votes string, f binary"), "quality-features")
    table = sorted(map(tuple, rows.groupBy("votes").count().collect()))
    if not table:
        return None, np.zeros((1 << BITS) + 1, np.float32), 0.5
    known, counts = map(list, zip(*table, strict=True))
    post = posteriors(known, counts)
    weights = train(rows, known, post, sum(counts)).astype(np.float32)
    sent = spark.sparkContext.broadcast(weights)

    def scored(batches):
        for batch in batches:
            p = scores([np.frombuffer(f, np.uint16) for f in batch.column(0).to_pylist()], sent.value)
            yield pa.RecordBatch.from_arrays([pa.array(p.view(np.int64))], names=["v"])  # bits of positive doubles are in their order

    bad = sum(c for c, p in zip(counts, post, strict=True) if p <= 0.5)
    cut = np.inf
    if bad < sum(counts):
        cut = float(np.int64(ranked(stored(rows.select("f").mapInArrow(scored, "v long"), "quality-scores"), bad)).view(np.float64))
    return spark.createDataFrame([(v, float(x)) for v, x in zip(known, post, strict=True)], "votes string, weak_good double"), weights, cut


def score_quality(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs with votes, weak_good, quality_score (0 to 1, higher is better) and quality_good added."""
    docs = docs.drop("votes", "weak_good", "quality_score", "quality_good")
    known, weights, cut = fit(docs, text_col)
    labelled = weak_labels(docs, known, text_col)
    sent = docs.sparkSession.sparkContext.broadcast(weights)
    schema = labelled.select("*").schema.add("quality_score", "double").add("quality_good", "boolean")
    text_at = labelled.columns.index(text_col)

    def scored(batches):
        s, w = Scorer(), sent.value
        for batch in batches:
            done = 0
            for _, texts in steps([batch], text_at, text_at):
                p = scores(s.features(texts), w)
                part = batch.slice(done, len(texts))
                done += len(texts)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(p, pa.float64()), pa.array(p >= cut, pa.bool_())], names=schema.names)

    return labelled.mapInArrow(scored, schema)
