"""The tally filter (fingerprints with embedded counters) and the rank-select filter (one slot a copy).

Both are immutable: a logical form (fp, cnt), one aggregation away from the items, from which slots and packed
blocks follow. Null keys are not stored; probing one gives null.
"""

from __future__ import annotations

import functools
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tally.functions.codec import count_slots
from tally.functions.hashing import canonical, fingerprint
from tally.operators import layout
from tally.plans.spec import DEFAULT_LOAD, FilterSpec, next_pow2, spec_for

Key = str | Sequence[str]


def cols(key: Key) -> list[str]:
    return [key] if isinstance(key, str) else list(key)


class TallyFilter:
    counters = True

    def __init__(self, logical: DataFrame, spec: FilterSpec):
        self.logical, self.spec = logical, spec

    # -- building -----------------------------------------------------------------------------------
    @classmethod
    def fp(cls, key: Key, spec: FilterSpec) -> Column:
        return fingerprint(*cols(key), p=spec.p, flavour=spec.flavour, seed=spec.seed)

    @classmethod
    def build(cls, df: DataFrame, key: Key, spec: FilterSpec | None = None, weight: str | None = None) -> TallyFilter:
        """Count fingerprints: partial sums where the rows are, then one exchange of distinct fingerprints."""
        if spec is None:
            spec = spec_for(df.select(F.approx_count_distinct(canonical(*cols(key)))).first()[0] * 2)
        if spec.counters != cls.counters:
            spec = FilterSpec(**{k: v for k, v in spec.record().items() if k != "r"} | {"counters": cls.counters})
        one = df.select(cls.fp(key, spec).alias("fp"), (F.col(weight).cast("bigint") if weight else F.lit(1).cast("bigint")).alias("cnt"))
        return cls(one.filter("fp is not null").groupBy("fp").agg(F.sum("cnt").alias("cnt")).filter("cnt > 0"), spec)

    def _new(self, logical: DataFrame, spec: FilterSpec | None = None) -> TallyFilter:
        return type(self)(logical, spec or self.spec)

    # -- probing ------------------------------------------------------------------------------------
    def probe(self, probes: DataFrame, key: Key) -> DataFrame:
        return probes.withColumn("fp", self.fp(key, self.spec))

    def count(self, probes: DataFrame, key: Key, how: str = "auto", limit_rows: int = 5_000_000) -> DataFrame:
        """probes with fp and est. broadcast is taken only below limit_rows entries; auto leaves it to the optimiser."""
        p = self.probe(probes, key)
        if how == "packed":
            return layout.packed_counts(self.blocks(), p, self.spec)
        side = self.logical.select("fp", F.col("cnt").alias("est"))
        if how == "broadcast" and side.limit(limit_rows + 1).count() <= limit_rows:
            side = F.broadcast(side)
        elif how in ("shuffle", "merge"):
            side = side.hint("merge" if how == "merge" else "shuffle_hash")
        return p.join(side, "fp", "left").withColumn("est", F.when(F.col("fp").isNotNull(), F.coalesce("est", F.lit(0).cast("bigint"))))

    def may_contain(self, probes: DataFrame, key: Key) -> DataFrame:
        return self.count(probes, key).withColumn("found", F.col("est") > 0).drop("est")

    def members(self, probes: DataFrame, key: Key) -> DataFrame:
        return self.probe(probes, key).join(self.logical.select("fp"), "fp", "left_semi")

    def non_members(self, probes: DataFrame, key: Key) -> DataFrame:
        return self.probe(probes, key).join(self.logical.select("fp"), "fp", "left_anti")

    def fast_rejects(self, probes: DataFrame, key: Key) -> DataFrame:
        """Probes that the home bit alone answers: no stored fingerprint has their quotient."""
        homes = self.logical.select(F.shiftright("fp", self.spec.r).alias("home")).distinct()
        return self.probe(probes, key).withColumn("home", F.shiftright("fp", self.spec.r)).join(homes, "home", "left_anti")

    # -- changing -----------------------------------------------------------------------------------
    def insert(self, df: DataFrame, key: Key, weight: str | None = None) -> TallyFilter:
        return self.merge(type(self).build(df, key, self.spec, weight))

    def delete(self, df: DataFrame, key: Key, on_missing: str = "clip") -> TallyFilter:
        """Take one count a row. Counts never fall below nothing; error raises for items that are not there."""
        gone = type(self).build(df, key, self.spec).logical.withColumnRenamed("cnt", "d")
        both = self.logical.join(gone, "fp", "full_outer")
        left = F.coalesce("cnt", F.lit(0)) - F.coalesce("d", F.lit(0))
        if on_missing == "error" and not both.filter(left < 0).isEmpty():
            raise ValueError("items to delete are not in the filter")
        if on_missing == "ignore":  # leave a fingerprint alone that has too few
            left = F.when(left < 0, F.coalesce("cnt", F.lit(0))).otherwise(left)
        return self._new(both.select("fp", F.greatest(left, F.lit(0)).alias("cnt")).filter("cnt > 0"))

    def resize(self, q: int) -> TallyFilter:
        """The same fingerprints cut elsewhere; no item is hashed again."""
        return self._new(self.logical, self.spec.resized(q))

    def grow_trace(self, start_q: int = 0) -> list[int]:
        """Exponents passed when doubling at the default load until all slots fit; the last one holds."""
        need, q, out = self.slots_used(), start_q, [start_q]
        while need > DEFAULT_LOAD * (1 << q):
            q += 1
            out.append(q)
        return out

    def merge(self, *others: TallyFilter) -> TallyFilter:
        for o in others:
            if not self.spec.mergeable(o.spec):
                raise ValueError("filters differ in fingerprint width, hash or seed")
        every = functools.reduce(DataFrame.unionByName, [o.logical for o in (self, *others)])
        return self._new(every.groupBy("fp").agg(F.sum("cnt").alias("cnt")))

    def merge_sized(self, *others: TallyFilter) -> TallyFilter:
        """Merged, with the next power of two of all inputs' slots."""
        need = sum(f.slots_used() for f in (self, *others))
        out = self.merge(*others)
        return out.resize(min(next_pow2(need).bit_length() - 1, self.spec.p - 2))

    def combine(self, other: TallyFilter, how: str) -> TallyFilter:
        """Multiset algebra: sum, union (larger count), intersect (smaller), except (difference)."""
        a, b = F.coalesce("cnt", F.lit(0)), F.coalesce("o", F.lit(0))
        c = {"sum": a + b, "union": F.greatest(a, b), "intersect": F.least(a, b), "except": F.greatest(a - b, F.lit(0))}[how]
        both = self.logical.join(other.logical.withColumnRenamed("cnt", "o"), "fp", "inner" if how == "intersect" else "left" if how == "except" else "full_outer")
        return self._new(both.select("fp", c.alias("cnt")).filter("cnt > 0"))

    # -- listing ------------------------------------------------------------------------------------
    def enumerate(self) -> DataFrame:
        return layout.split(self.logical, self.spec).repartitionByRange("shard", "fp").sortWithinPartitions("shard", "fp").select("fp", "cnt")

    def top_k(self, k: int) -> DataFrame:
        return self.logical.orderBy(F.desc("cnt"), "fp").limit(k)

    def singletons(self) -> DataFrame:
        return self.logical.filter("cnt = 1")

    def repeats(self, least: int = 2) -> DataFrame:
        return self.logical.filter(F.col("cnt") >= least)

    # -- layout -------------------------------------------------------------------------------------
    def runs(self) -> DataFrame:
        return layout.place_runs(self.logical, self.spec)

    def slots(self) -> DataFrame:
        return layout.slots(self.logical, self.spec)

    def blocks(self) -> DataFrame:
        return layout.pack(self.logical, self.spec)

    def slots_used(self) -> int:
        return int(layout.with_widths(self.logical, self.spec).agg(F.sum("w")).first()[0] or 0)

    def stats(self) -> DataFrame:
        """One row: distinct, total, slots_used, load, max_cnt, max_run."""
        w = layout.with_widths(self.logical, self.spec)
        return w.groupBy("shard", "quot").agg(F.count("*").alias("k"), F.sum("cnt").alias("t"), F.sum("w").alias("w"), F.max("cnt").alias("m")).agg(
            F.sum("k").alias("distinct_fps"), F.sum("t").alias("total"), F.sum("w").alias("slots_used"), (F.sum("w") / F.lit(float(1 << self.spec.q))).alias("load"), F.max("m").alias("max_cnt"), F.max("w").alias("max_run")
        )


class RankSelectFilter(TallyFilter):
    """Duplicates are copies of the remainder; counting is counting copies."""

    counters = False


def unary_usage(logical: DataFrame, spec: FilterSpec) -> DataFrame:
    """Slots with counters and with copies, in one row."""
    s = layout.split(logical, spec)
    return s.agg(F.sum(count_slots(F.col("rem"), F.col("cnt"), spec.r)).alias("tally_slots"), F.sum("cnt").alias("unary_slots"))


def clusters(runs: DataFrame) -> DataFrame:
    """(shard, cluster, first_slot, length) of maximal stretches of used slots."""
    from pyspark.sql import Window

    w = Window.partitionBy("shard").orderBy("quot")
    new = F.when(F.col("start") == F.lag("run_end").over(w) + 1, 0).otherwise(1)
    r = runs.withColumn("new", new).withColumn("cluster", F.sum("new").over(w))
    return r.groupBy("shard", "cluster").agg(F.min("start").alias("first_slot"), (F.max("run_end") - F.min("start") + 1).alias("length"))


def first_unused(runs: DataFrame, at: DataFrame) -> DataFrame:
    """at (shard, x) with free: the first slot from x on that no run covers."""
    c = clusters(runs).select("shard", "first_slot", (F.col("first_slot") + F.col("length")).alias("after"))
    # a cluster covers x for one range only, so the join matches at most one row
    j = at.alias("p").join(c.alias("c"), (F.col("p.shard") == F.col("c.shard")) & (F.col("x") >= F.col("first_slot")) & (F.col("x") < F.col("after")), "left")
    return j.select("p.shard", "x", F.coalesce("after", "x").alias("free"))


def prefilter_join(left: DataFrame, right: DataFrame, on: str, spec: FilterSpec, how: str = "inner") -> DataFrame:
    """left join right after dropping rows of left that the filter of right's keys excludes (inner and left_semi only)."""
    if how not in ("inner", "left_semi"):
        raise ValueError("a pre-filter drops unmatched rows")
    kept = TallyFilter.build(right, on, spec).members(left, on).drop("fp")
    return kept.join(right, on, how)
