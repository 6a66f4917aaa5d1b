"""Mixing sources to target weights by temperature. DataFrame functions only.

Token shares q of the sources become weights proportional to q^a. The exponent a in [0, 1] is bisected (in
33 parts a round, from power sums, so the number of sources is free) to the smallest that keeps every
source's repetition within ``max_repeats``, or to the one that meets ``entropy`` (nats) if given, and never
below the repetition limit. Each source's documents fall into hashed blocks. A source of weight w gets
w * budget tokens: whole epochs, each a permutation of its blocks, and a last part made of the first blocks
of one more permutation; the block at its end gives the documents that still fit, in hashed order. There are
about a thousand documents of the table a block, so no task sorts more than that many of one source.

The limit holds whatever is asked for: a budget above ``max_repeats`` times the corpus is cut to that, and an
entropy that no mix reaches gives the mix nearest to it, which are the plain shares.

Edge cases: a null source is a source of its own; documents without words never run over a budget and come
with their block; sources without any word get nothing; rows that share an id each count and share a place; a
null id has a place of its own; a budget of None is the size of the corpus; input columns are only read; an
empty table gives an empty result. Ties of rank and place, whose chance is 2^-60 a pair, are ordered by doc_id.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tally.functions.hashing import hex_bits
from tally.llm.common import stored

#: Blocks of a source at least, and documents of the table a block beyond.
BLOCKS, BLOCK_DOCS = 1024, 1000
SCHEMA = "doc_id long, source string, epoch int, rank long, place long, weight double"


def word_count(text: Column) -> Column:
    return F.size(F.array_remove(F.split(F.coalesce(text, F.lit("")), r"\s+"), "")).cast("long")


def order_of(seed: int, *parts: Column | str) -> Column:
    """60 bits that order blocks or documents, the same in every engine."""
    cs = [F.coalesce((F.col(p) if isinstance(p, str) else p).cast("string"), F.lit("null")) for p in parts]
    return hex_bits(F.concat_ws(":", F.lit(str(seed)), *cs))


def exponent(shares: DataFrame, budget_share: float, max_repeats: float, entropy: float | None, rounds: int = 6) -> float:
    """The exponent for shares(q), q > 0."""
    lo, hi = 0.0, 1.0
    for _ in range(rounds):
        grid = [lo + (hi - lo) * i / 32 for i in range(33)]
        a = shares.select("q", F.explode(F.array(*map(F.lit, grid))).alias("a"))
        p = F.pow("q", F.col("a"))
        got = a.groupBy("a").agg(F.sum(p).alias("z"), F.sum(p * F.log("q")).alias("e"), F.max(F.pow("q", F.col("a") - 1)).alias("m")).orderBy("a").collect()
        # flatter mixes have more entropy and more repetition: both hold from some exponent on
        fits = [r.a for r in got if r.m / r.z * budget_share <= max_repeats and (entropy is None or math.log(r.z) - r.a * r.e / r.z <= entropy)]
        hi = min(fits, default=hi)
        lo = max([g for g in grid if g < hi], default=lo)
        if hi == 0.0:
            break
    return hi


def mix(docs: DataFrame, budget: int | None = None, max_repeats: float = 2.0, entropy: float | None = None, blocks: int | None = None, seed: int = 7) -> DataFrame:
    """(doc_id, source, epoch, rank, place, weight): each row is one use of a document; order by (epoch, rank, place, doc_id) within a source."""
    rows = docs.select("doc_id", "source", order_of(seed + 1, "doc_id").alias("place"), word_count(F.col("text")).alias("tokens"))
    rows = stored(rows, "mix-counts")
    if blocks is None:
        blocks = max(BLOCKS, 1 << max(0, math.ceil(rows.count() / BLOCK_DOCS) - 1).bit_length())
    rows = rows.withColumn("block", F.pmod(order_of(seed, "doc_id"), F.lit(blocks)).cast("int"))
    per = stored(rows.groupBy("source", "block").agg(F.sum("tokens").alias("tokens")), "mix-blocks")
    src = per.groupBy("source").agg(F.sum("tokens").alias("total"))
    whole = src.agg(F.sum("total")).first()[0] or 0
    if not whole:
        return docs.sparkSession.createDataFrame([], SCHEMA)
    budget = min(whole if budget is None else budget, math.floor(max_repeats * whole))
    shares = src.filter("total > 0").select("source", "total", (F.col("total") / F.lit(whole)).alias("q"))
    a = exponent(shares, budget / whole, max_repeats, entropy)
    norm = shares.agg(F.sum(F.pow("q", F.lit(a)))).first()[0]
    own = F.least(F.floor(F.col("weight") * F.lit(budget)), F.floor(F.col("total") * F.lit(float(max_repeats))))
    src = shares.withColumn("weight", F.pow("q", F.lit(a)) / F.lit(norm)).withColumn("own", own.cast("long"))
    src = src.withColumn("epochs", F.floor(F.col("own") / F.col("total")).cast("int")).withColumn("rest", F.col("own") - F.col("epochs") * F.col("total"))
    # the last, partial epoch: blocks in their order until the rest is spent
    order = Window.partitionBy("source").orderBy(order_of(seed, "block", "epochs"), "block")
    cut = per.join(src.withColumnRenamed("source", "own_source"), F.col("source").eqNullSafe(F.col("own_source"))).drop("own_source").withColumn("upto", F.sum("tokens").over(order))
    state = F.when(F.col("upto") <= F.col("rest"), "in").when(F.col("upto") - F.col("tokens") < F.col("rest"), "edge").otherwise("out")
    cut = stored(cut.select("source", "block", "epochs", "weight", "rest", (F.col("upto") - F.col("tokens")).alias("before"), state.alias("state")), "mix-cut")
    by_block = rows.alias("r").join(cut.alias("c"), F.col("r.source").eqNullSafe(F.col("c.source")) & (F.col("r.block") == F.col("c.block"))).select("r.*", "c.epochs", "c.weight", "c.rest", "c.before", "c.state")
    inside = Window.partitionBy("source", "block").orderBy("place", "doc_id")
    edge = by_block.filter("state = 'edge'").withColumn("spent", F.col("before") + F.sum("tokens").over(inside))
    edge = edge.withColumn("uses", F.col("epochs") + F.when(F.col("spent") <= F.col("rest"), 1).otherwise(0)).drop("spent")
    rest = by_block.filter("state <> 'edge'").withColumn("uses", F.col("epochs") + F.when(F.col("state") == "in", 1).otherwise(0))
    used = rest.unionByName(edge).filter("uses > 0").select("doc_id", "source", "block", "place", "weight", F.explode(F.sequence(F.lit(0), F.col("uses") - 1)).alias("epoch"))
    # a block's place in the epoch's permutation, computed, not sorted
    return used.select("doc_id", "source", "epoch", order_of(seed, "block", "epoch").alias("rank"), "place", "weight")
