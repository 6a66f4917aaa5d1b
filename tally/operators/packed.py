"""Filters that live in packed blocks: every operation reads the slots, by shards, and none the logical form."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tally.operators import layout
from tally.operators.filters import Key, RankSelectFilter, TallyFilter
from tally.plans.spec import FilterSpec


class PackedFilter:
    """Blocks (layout.BLOCKS) of a tally or rank-select filter.

    A probe finds its shard and home bit; an empty one rejects it, and rank and select find the run of another.
    Inserting, deleting and merging decode the shards that meet, add, and pack again: one exchange by shard.
    """

    def __init__(self, blocks: DataFrame, spec: FilterSpec):
        self.blocks, self.spec = blocks, spec

    @staticmethod
    def kind(spec: FilterSpec) -> type[TallyFilter]:
        return TallyFilter if spec.counters else RankSelectFilter

    @classmethod
    def of(cls, f: TallyFilter) -> PackedFilter:
        return cls(f.blocks(), f.spec)

    @classmethod
    def build(cls, df: DataFrame, key: Key, spec: FilterSpec, weight: str | None = None) -> PackedFilter:
        return cls.of(cls.kind(spec).build(df, key, spec, weight))

    def logical(self) -> TallyFilter:
        return self.kind(self.spec)(layout.unpack_blocks(self.blocks, self.spec), self.spec)

    def count(self, probes: DataFrame, key: Key) -> DataFrame:
        """probes with fp and est."""
        p = probes.withColumn("fp", TallyFilter.fp(key, self.spec))
        out = layout.packed_counts(self.blocks, p, self.spec)
        return out.withColumn("est", F.when(F.col("fp").isNotNull(), F.coalesce("est", F.lit(0).cast("bigint"))))

    def may_contain(self, probes: DataFrame, key: Key) -> DataFrame:
        return self.count(probes, key).withColumn("found", F.col("est") > 0).drop("est")

    def members(self, probes: DataFrame, key: Key) -> DataFrame:
        return self.count(probes, key).filter("est > 0").drop("est")

    def non_members(self, probes: DataFrame, key: Key) -> DataFrame:
        return self.count(probes, key).filter("est = 0").drop("est")

    def merge(self, *others: PackedFilter) -> PackedFilter:
        """The sum of K filters; those cut elsewhere are cut alike first, without hashing an item again."""
        for o in others:
            if not self.spec.mergeable(o.spec) or self.spec.counters != o.spec.counters:
                raise ValueError("filters differ in kind, fingerprint width, hash or seed")
        alike = [o if (o.spec.q, o.spec.shard_bits) == (self.spec.q, self.spec.shard_bits) else o.cut_as(self.spec) for o in others]
        return PackedFilter(layout.merge_blocks([self.blocks, *(o.blocks for o in alike)], self.spec), self.spec)

    def cut_as(self, spec: FilterSpec) -> PackedFilter:
        return PackedFilter(layout.pack(self.logical().logical, spec), spec)

    def resize(self, q: int) -> PackedFilter:
        return self.cut_as(self.spec.resized(q))

    def insert(self, df: DataFrame, key: Key, weight: str | None = None) -> PackedFilter:
        return self.merge(PackedFilter.build(df, key, self.spec, weight))

    def delete(self, df: DataFrame, key: Key) -> PackedFilter:
        gone = self.kind(self.spec).build(df, key, self.spec).logical
        return PackedFilter(layout.delete_from_blocks(self.blocks, gone, self.spec), self.spec)

    def bits(self) -> DataFrame:
        """One row: blocks, and the bits that they hold (two words, an offset of a byte and the values)."""
        one = F.octet_length("remainders") * 8 + 2 * 64 + 8
        return self.blocks.agg(F.count("*").alias("blocks"), F.sum(one).cast("bigint").alias("bits"))
