"""The Bloom family: plain, counting, spectral, scalable, by epochs, buffered.

Cells are rows (pos, cnt), so building is one aggregation and a probe joins its k cells. ``bits`` packs the
cells of a plain filter into bitmaps.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tally.functions.hashing import canonical, hex_bits, positions


@dataclass(frozen=True)
class BloomSpec:
    m: int
    k: int
    counter_bits: int = 62

    @classmethod
    def of(cls, n: int, delta: float, counter_bits: int = 62) -> BloomSpec:
        m = math.ceil(n * math.log2(1 / delta) / math.log(2))
        return cls(m, max(1, round(m / n * math.log(2))), counter_bits)


class Bloom:
    def __init__(self, cells: DataFrame, spec: BloomSpec):
        self.cells, self.spec = cells, spec

    @classmethod
    def build(cls, df: DataFrame, key: str, spec: BloomSpec) -> Bloom:
        at = df.filter(F.col(key).isNotNull()).select(F.explode(positions(canonical(key), spec.k, spec.m)).alias("pos"))
        return cls(at.distinct(), spec)

    def may_contain(self, probes: DataFrame, key: str) -> DataFrame:
        """probes (distinct keys) with found: all k cells set."""
        p = probes.select(F.col(key), F.explode(F.array_distinct(positions(canonical(key), self.spec.k, self.spec.m))).alias("pos"))
        hit = p.join(self.cells.select("pos", F.lit(1).alias("on")), "pos", "left")
        return hit.groupBy(key).agg((F.count("*") == F.count("on")).alias("found"))

    def union(self, other: Bloom) -> Bloom:
        """Bitwise or; both need the same shape."""
        if self.spec != other.spec:
            raise ValueError("filters differ in shape")
        return Bloom(self.cells.union(other.cells).distinct(), self.spec)

    def bits(self) -> DataFrame:
        """(bucket, bits) bitmaps of 32768 cells."""
        return self.cells.groupBy(F.call_function("bitmap_bucket_number", F.col("pos") + 1).alias("bucket")).agg(F.call_function("bitmap_construct_agg", F.call_function("bitmap_bit_position", F.col("pos") + 1)).alias("bits"))

    def fill(self) -> float:
        return self.cells.count() / self.spec.m


class BloomBits:
    """A plain filter as bits: slices (slice, bits) of SLICE cells, of at most LIMIT bytes in all.

    Tasks set bits of their own and slices are or-ed after one exchange; all bits then go to every executor,
    which LIMIT bounds. A larger filter keeps its cells as rows (``Bloom``), or is cut by key first.
    """

    SLICE, LIMIT = 1 << 18, 64 << 20

    def __init__(self, bits: DataFrame, spec: BloomSpec, flavour: str = "xx64"):
        self.bits, self.spec, self.flavour = bits, spec, flavour

    @classmethod
    def build(cls, df: DataFrame, key: str, spec: BloomSpec, flavour: str = "xx64") -> BloomBits:
        if spec.m > 8 * cls.LIMIT:
            raise ValueError("more cells than fit a broadcast: use Bloom")
        size = cls.SLICE

        def local(batches):
            own = np.zeros(-(-spec.m // size) * size // 8, np.uint8)
            for b in batches:
                at = b.column(0).flatten().to_numpy()
                np.bitwise_or.at(own, at >> 3, (1 << (at & 7)).astype(np.uint8))
            parts = own.reshape(-1, size // 8)
            used = np.flatnonzero(parts.any(axis=1))
            yield pa.RecordBatch.from_pydict({"slice": pa.array(used, pa.int32()), "bits": pa.array([parts[i].tobytes() for i in used], pa.binary())})

        def joined(table):
            bits = np.bitwise_or.reduce([np.frombuffer(x, np.uint8) for x in table.column("bits").to_pylist()])
            return pa.table({"slice": table.column("slice").slice(0, 1), "bits": pa.array([bits.tobytes()], pa.binary())})

        at = df.filter(F.col(key).isNotNull()).select(positions(canonical(key), spec.k, spec.m, flavour))
        kind = "slice int, bits binary"
        return cls(at.mapInArrow(local, kind).groupBy("slice").applyInArrow(joined, kind), spec, flavour)

    def may_contain(self, probes: DataFrame, key: str) -> DataFrame:
        """probes with found; a null key is not found."""
        t, size = self.bits.toArrow(), self.SLICE
        bits = np.zeros(-(-self.spec.m // size) * size // 8, np.uint8)
        for i, b in zip(t.column("slice").to_pylist(), t.column("bits").to_pylist(), strict=True):
            bits[i * size // 8 : (i + 1) * size // 8] = np.frombuffer(b, np.uint8)
        sent, k = probes.sparkSession.sparkContext.broadcast(bits), self.spec.k
        schema = probes.select("*").schema.add("found", "boolean")

        def test(batches):
            held = sent.value
            for b in batches:
                at = b.column(b.num_columns - 1).flatten().to_numpy().reshape(-1, k)
                ok = (held[at >> 3] >> (at & 7).astype(np.uint8) & 1).all(axis=1)
                yield pa.RecordBatch.from_arrays([*b.columns[:-2], pa.array(ok & b.column(b.num_columns - 2).to_numpy(zero_copy_only=False))], names=schema.names)

        some = F.coalesce(canonical(key), F.lit(""))
        return probes.select("*", F.col(key).isNotNull(), positions(some, k, self.spec.m, self.flavour)).mapInArrow(test, schema)


class CountingBloom(Bloom):
    """Cells count, up to 2^counter_bits - 1, where they stick: neither rising nor, ever after, falling."""

    @classmethod
    def build(cls, df: DataFrame, key: str, spec: BloomSpec) -> CountingBloom:
        at = df.filter(F.col(key).isNotNull()).select(F.explode(F.array_distinct(positions(canonical(key), spec.k, spec.m))).alias("pos"))
        top = (1 << spec.counter_bits) - 1
        return cls(at.groupBy("pos").agg(F.least(F.count("*"), F.lit(top)).alias("cnt")), spec)

    def count(self, probes: DataFrame, key: str) -> DataFrame:
        p = probes.select(F.col(key), F.explode(F.array_distinct(positions(canonical(key), self.spec.k, self.spec.m))).alias("pos"))
        return p.join(self.cells, "pos", "left").groupBy(key).agg(F.min(F.coalesce("cnt", F.lit(0).cast("bigint"))).alias("est"))

    def may_contain(self, probes: DataFrame, key: str) -> DataFrame:
        return self.count(probes, key).select(key, (F.col("est") > 0).alias("found"))

    def delete(self, df: DataFrame, key: str) -> CountingBloom:
        top = (1 << self.spec.counter_bits) - 1
        d = CountingBloom.build(df, key, BloomSpec(self.spec.m, self.spec.k)).cells.withColumnRenamed("cnt", "d")
        left = F.when(F.col("cnt") >= top, F.col("cnt")).otherwise(F.greatest(F.col("cnt") - F.coalesce("d", F.lit(0)), F.lit(0)))
        return CountingBloom(self.cells.join(d, "pos", "left").select("pos", left.alias("cnt")).filter("cnt > 0"), self.spec)

    def saturated(self) -> DataFrame:
        return self.cells.filter(F.col("cnt") >= (1 << self.spec.counter_bits) - 1)

    def rebuild(self, df: DataFrame, key: str, counter_bits: int) -> CountingBloom:
        """Saturation cannot be undone from the cells: count the items again with wider ones."""
        return CountingBloom.build(df, key, BloomSpec(self.spec.m, self.spec.k, counter_bits))


class Spectral(CountingBloom):
    """Counters of variable width: counts as the counting filter's, space by the bits each cell needs."""

    def space(self) -> DataFrame:
        """One row: cells, counter_bits in total, bits with one marker bit a cell."""
        width = F.length(F.bin("cnt"))
        return self.cells.agg(F.count("*").alias("cells"), F.sum(width).cast("bigint").alias("counter_bits")).withColumn("bits", F.col("counter_bits") + F.lit(self.spec.m))


def minimal_increase(keys: list[str], spec: BloomSpec, where) -> dict[int, int]:
    """Raise only a key's smallest cells, one item after another: tighter, but tied to the order and without deletes."""
    cells: dict[int, int] = {}
    for k in keys:
        at = set(where(k))
        low = min(cells.get(p, 0) for p in at)
        for p in at:
            if cells.get(p, 0) == low:
                cells[p] = low + 1
    return cells


class MinimalIncrease(CountingBloom):
    """Cells by minimal increase, inserted in order of keys. No deletes.

    Each key belongs to one of ``parts`` slices of the cells (by its hash), so slices are filled side by side. All
    copies of a key come together, and c copies lift its cells to at least (their least) + c: hence one step a
    key, however frequent, and a slice of some m / parts cells in a task.
    """

    def __init__(self, cells: DataFrame, spec: BloomSpec, parts: int):
        super().__init__(cells, spec)
        self.parts = parts

    @staticmethod
    def places(key, spec: BloomSpec, parts: int):
        """Cell numbers inside the key's slice; the slice is the part number."""
        return F.array_distinct(positions(key, spec.k, -(-spec.m // parts)))

    @staticmethod
    def part(key, parts: int):
        return F.pmod(F.xxhash64(key), F.lit(parts)).cast("int")

    @classmethod
    def build(cls, df: DataFrame, key: str, spec: BloomSpec, parts: int | None = None) -> MinimalIncrease:
        parts = parts or max(8, spec.m >> 20)
        k, size = canonical(key), -(-spec.m // parts)
        one = df.filter(F.col(key).isNotNull()).select(k.alias("key")).groupBy("key").agg(F.count("*").alias("cnt"))
        one = one.select(cls.part(F.col("key"), parts).alias("part"), "key", "cnt", cls.places(F.col("key"), spec, parts).alias("at"))

        def fill(table: pa.Table) -> pa.Table:
            table = table.sort_by("key")
            cells, at = np.zeros(size, np.int64), table.column("at").combine_chunks()
            edge, flat = at.offsets.to_numpy(), at.values.to_numpy()
            for i, c in enumerate(table.column("cnt").to_numpy()):
                mine = flat[edge[i] : edge[i + 1]]
                cells[mine] = np.maximum(cells[mine], cells[mine].min() + c)
            used = np.flatnonzero(cells)
            return pa.table({"part": pa.array(np.full(len(used), table.column("part")[0].as_py(), np.int32)), "pos": pa.array(used), "cnt": pa.array(cells[used])})

        return cls(one.groupBy("part").applyInArrow(fill, "part int, pos bigint, cnt bigint"), spec, parts)

    def count(self, probes: DataFrame, key: str) -> DataFrame:
        k = canonical(key)
        p = probes.select(F.col(key), self.part(k, self.parts).alias("part"), F.explode(self.places(k, self.spec, self.parts)).alias("pos"))
        return p.join(self.cells, ["part", "pos"], "left").groupBy(key).agg(F.min(F.coalesce("cnt", F.lit(0).cast("bigint"))).alias("est"))

    def delete(self, df: DataFrame, key: str):
        raise NotImplementedError("cells raised by minimal increase cannot be lowered")


class Scalable:
    """A series of filters, each twice as large and half as wrong; an item's arrival says which is open."""

    def __init__(self, levels: list[tuple[Bloom, int]]):
        self.levels = levels

    @staticmethod
    def level(rank, base: int):
        """Level of the rank-th item (from 0): levels hold base, 2 base, 4 base, ..."""
        # bits of rank div base + 1 less one: whole numbers, so no rounding at a level's edge
        return F.length(F.bin(F.call_function("div", rank, F.lit(base)) + 1)) - 1

    @classmethod
    def build(cls, df: DataFrame, key: str, rank: str, base: int, delta: float) -> Scalable:
        """As many levels as the last rank needs: ceil(log2(n / base + 1)) for n items."""
        at = df.withColumn("level", cls.level(F.col(rank).cast("bigint"), base))
        top = at.agg(F.max("level")).first()[0] or 0
        return cls([(Bloom.build(at.filter(F.col("level") == i), key, BloomSpec.of(base << i, delta / 2 ** (i + 1))), i) for i in range(top + 1)])

    def may_contain(self, probes: DataFrame, key: str) -> DataFrame:
        found = [b.may_contain(probes, key) for b, _ in self.levels]
        out = found[0]
        for f in found[1:]:
            out = out.unionByName(f)
        return out.groupBy(key).agg(F.max("found").alias("found"))


class EpochBloom:
    """A filter for each epoch; old ones are dropped whole, as single items cannot be deleted."""

    def __init__(self, cells: DataFrame, spec: BloomSpec):
        self.cells, self.spec = cells, spec

    @classmethod
    def build(cls, df: DataFrame, key: str, epoch: str, spec: BloomSpec) -> EpochBloom:
        at = df.filter(F.col(key).isNotNull()).select(F.col(epoch).alias("epoch"), F.explode(positions(canonical(key), spec.k, spec.m)).alias("pos"))
        return cls(at.distinct(), spec)

    def since(self, epoch: int) -> Bloom:
        return Bloom(self.cells.filter(F.col("epoch") >= epoch).select("pos").distinct(), self.spec)


def buffered_pages(df: DataFrame, key: str, spec: BloomSpec, page_bits: int = 32_768, buffer: int = 1_000, parts: int = 8) -> DataFrame:
    """(part, flush, pages): distinct pages written when a buffer of so many items is emptied into a filter on flash.

    Items come in order of keys, dealt over ``parts`` buffers; one window orders the items of one buffer.
    """
    part = hex_bits(canonical(key)) % parts
    rows = df.select(F.col(key), part.alias("part")).withColumn("flush", F.call_function("div", F.row_number().over(Window.partitionBy("part").orderBy(key)) - 1, F.lit(buffer)))
    at = rows.select("part", "flush", F.explode(positions(canonical(key), spec.k, spec.m)).alias("pos"))
    return at.groupBy("part", "flush").agg(F.countDistinct(F.call_function("div", F.col("pos"), F.lit(page_bits))).alias("pages"))


def buffer_parts(n: int) -> int:
    """Buffers for n items: eight, and one for each 100,000 items beyond."""
    return max(8, n // 100_000)
