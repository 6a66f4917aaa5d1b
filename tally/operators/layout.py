"""Placing fingerprints in slots: two window functions do what inserting and shifting does one by one.

Runs sorted by quotient with widths w have S = widths before; run b starts at S_b + max over i <= b of
(quotient_i - S_i). Shards are ranges of quotients, each with its own slots, so no window sees a whole table.
"""

from __future__ import annotations

import functools

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tally.functions.bits import np_rank, np_select
from tally.functions.codec import count_slots, encode_count, np_decode, np_encode
from tally.plans.spec import FilterSpec

BLOCK = 64
BLOCKS = "shard int, block bigint, offset int, occupieds bigint, runends bigint, remainders binary"


def split(df: DataFrame, spec: FilterSpec, fp: str = "fp") -> DataFrame:
    """df with shard, quot (inside its shard) and rem."""
    low = spec.q - spec.shard_bits
    f = F.col(fp)
    return df.withColumns({"shard": F.shiftright(f, spec.p - spec.shard_bits).cast("int"), "quot": F.shiftright(f, spec.r).bitwiseAND(F.lit((1 << low) - 1)), "rem": f.bitwiseAND(F.lit((1 << spec.r) - 1))})


def with_widths(logical: DataFrame, spec: FilterSpec) -> DataFrame:
    """(shard, quot, rem, cnt, w): slots each fingerprint takes, by codec or one a copy."""
    w = count_slots(F.col("rem"), F.col("cnt"), spec.r) if spec.counters else F.col("cnt")
    return split(logical, spec).withColumn("w", w)


def place_runs(logical: DataFrame, spec: FilterSpec) -> DataFrame:
    """(shard, quot, width, start, run_end) of every run of a logical filter (fp, cnt)."""
    runs = with_widths(logical, spec).groupBy("shard", "quot").agg(F.sum("w").alias("width"))
    return place(runs)


def place(runs: DataFrame) -> DataFrame:
    order = Window.partitionBy("shard").orderBy("quot")
    before = F.sum("width").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("width")
    runs = runs.withColumn("s", before)
    start = F.col("s") + F.max(F.col("quot") - F.col("s")).over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return runs.select("shard", "quot", "width", start.alias("start"), (start + F.col("width") - 1).alias("run_end"))


def slots(logical: DataFrame, spec: FilterSpec) -> DataFrame:
    """(shard, slot, quot, value, role, is_runend): the slot array as rows."""
    if spec.counters:
        values = F.transform(encode_count(F.col("rem"), F.col("cnt"), spec.r), lambda v, i: F.struct(v.alias("value"), F.when(i == 0, "rem").otherwise("ctr").alias("role")))
        values = F.when((F.col("cnt") == 2) | ((F.col("rem") == 0) & (F.col("cnt") <= 3)), F.transform(values, lambda x: F.struct(x["value"].alias("value"), F.lit("rem").alias("role")))).otherwise(values)
    else:
        values = F.array_repeat(F.struct(F.col("rem").alias("value"), F.lit("rem").alias("role")), F.col("cnt").cast("int"))
    one = with_widths(logical, spec).withColumn("vals", values)
    order = Window.partitionBy("shard", "quot").orderBy("rem")
    one = one.withColumn("at", F.sum("w").over(order) - F.col("w")).select("shard", "quot", "at", F.posexplode("vals").alias("i", "v"))
    out = one.join(place_runs(logical, spec), ["shard", "quot"])
    slot = F.col("start") + F.col("at") + F.col("i")
    return out.select("shard", slot.alias("slot"), "quot", F.col("v.value").alias("value"), F.col("v.role").alias("role"), (slot == F.col("run_end")).alias("is_runend"))


def offsets(runs: DataFrame, every: int = BLOCK) -> DataFrame:
    """(shard, i, offset) for slots i = 0, every, ...: end of the last run of a quotient up to i, less i, at least 0."""
    last = runs.groupBy("shard").agg(F.max(F.greatest("run_end", "quot")).alias("last"))
    marks = last.select("shard", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("last"), F.lit(every).cast("bigint"))).alias("i"))
    both = runs.select("shard", F.col("quot").alias("i"), "run_end", F.lit(0).alias("mark")).unionByName(marks.select("shard", "i", F.lit(None).cast("bigint").alias("run_end"), F.lit(1).alias("mark")))
    w = Window.partitionBy("shard").orderBy("i", "mark").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = both.withColumn("e", F.last("run_end", ignorenulls=True).over(w))
    return both.filter("mark = 1").select("shard", "i", F.greatest(F.coalesce(F.col("e") - F.col("i"), F.lit(0)), F.lit(0)).cast("int").alias("offset"))


def pack_bits(values: np.ndarray, r: int) -> bytes:
    """64 values of r bits, the lowest bit first."""
    bits = (values.astype(np.uint64)[:, None] >> np.arange(r, dtype=np.uint64)) & np.uint64(1)
    return np.packbits(bits.astype(np.uint8).ravel(), bitorder="little").tobytes()


def unpack_bits(data: bytes, r: int) -> np.ndarray:
    bits = np.unpackbits(np.frombuffer(data, np.uint8), bitorder="little")[: BLOCK * r].reshape(-1, r)
    return (bits.astype(np.uint64) << np.arange(r, dtype=np.uint64)).sum(1).astype(np.int64)


def pack_blocks(slot_rows: DataFrame, spec: FilterSpec) -> DataFrame:
    """The slot array as blocks of 64 slots: an offset, two bit words, and bit-packed values. The form by windows; ``pack`` does without slots as rows."""
    r = spec.r

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        n = int(max(pdf.slot.max(), pdf.quot.max())) // BLOCK + 1
        value, occ, end = np.zeros(n * BLOCK, np.int64), np.zeros(n * BLOCK, bool), np.zeros(n * BLOCK, bool)
        value[pdf.slot] = pdf.value
        occ[pdf.quot] = True
        end[pdf.slot[pdf.is_runend]] = True
        ends = pdf[pdf.is_runend].sort_values("quot")
        at = np.arange(n) * BLOCK
        k = np.searchsorted(ends.quot.to_numpy(), at, "right") - 1
        off = np.where(k >= 0, np.maximum(ends.slot.to_numpy()[np.maximum(k, 0)] - at, 0), 0)
        words = lambda b: np.packbits(b.reshape(-1, BLOCK), axis=1, bitorder="little").view("<i8").ravel()
        return pd.DataFrame({"shard": int(pdf.shard.iloc[0]), "block": np.arange(n), "offset": off.astype(np.int32), "occupieds": words(occ), "runends": words(end), "remainders": [pack_bits(v, r) for v in value.reshape(-1, BLOCK)]})

    return slot_rows.groupBy("shard").applyInPandas(pack, BLOCKS)


class PackedShard:
    """Lookups on the packed blocks of one shard, all probes at once.

    The home bit answers most absent keys. Otherwise the number of home bits up to the home slot tells which
    run end to look for; counts of run ends by block find its block, and select its bit.
    """

    def __init__(self, pdf: pd.DataFrame, r: int):
        pdf = pdf.sort_values("block")
        self.r = r
        self.occ, self.end = pdf.occupieds.to_numpy().view(np.uint64), pdf.runends.to_numpy().view(np.uint64)
        self.offset = pdf.offset.to_numpy()
        self.values = np.concatenate([unpack_bits(d, r) for d in pdf.remainders])
        self.occ_upto = np.cumsum(np.bitwise_count(self.occ).astype(np.int64))
        self.end_upto = np.cumsum(np.bitwise_count(self.end).astype(np.int64))

    def run_end(self, quot: np.ndarray) -> np.ndarray:
        """Slot of the end of the last run with a quotient up to quot; -1 where there is none."""
        b = quot // BLOCK
        t = np.where(b > 0, self.occ_upto[np.maximum(b - 1, 0)], 0) + np_rank(self.occ[b], quot % BLOCK)
        at = np.searchsorted(self.end_upto, t, "left")
        at = np.minimum(at, len(self.end) - 1)
        within = t - np.where(at > 0, self.end_upto[np.maximum(at - 1, 0)], 0)
        return np.where(t > 0, at * BLOCK + np_select(self.end[at], within), -1)

    def occupied(self, quot: np.ndarray) -> np.ndarray:
        ok = quot // BLOCK < len(self.occ)
        b = np.minimum(quot // BLOCK, len(self.occ) - 1)
        return ok & ((self.occ[b] >> (quot % BLOCK).astype(np.uint64)) & np.uint64(1)).astype(bool)

    def offset_of(self, i: np.ndarray) -> np.ndarray:
        """Offset of any slot from its block's sampled one: rank the home bits between, go on by as many run ends."""
        b = i // BLOCK
        base = b * BLOCK + self.offset[b]
        first = np.where((self.occ[b] & np.uint64(1)) > 0, 1, 0)
        more = np_rank(self.occ[b], i % BLOCK) - first
        # run ends up to and including base, plus those of the quotients between
        has = self.run_end(b * BLOCK) >= 0
        seen = np.where(has & (self.run_end(b * BLOCK) >= b * BLOCK), base, b * BLOCK - 1)
        blk = np.minimum(np.maximum(seen, 0) // BLOCK, len(self.end) - 1)
        upto = np.where(seen >= 0, np.where(blk > 0, self.end_upto[np.maximum(blk - 1, 0)], 0) + np_rank(self.end[blk], np.maximum(seen, 0) % BLOCK), 0)
        t = upto + more
        at = np.minimum(np.searchsorted(self.end_upto, t, "left"), len(self.end) - 1)
        slot = at * BLOCK + np_select(self.end[at], t - np.where(at > 0, self.end_upto[np.maximum(at - 1, 0)], 0))
        return np.where(more > 0, np.maximum(slot - i, 0), np.maximum(seen - i, 0))

    def runs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(quotients, first slots, last slots) of all runs."""
        bits = lambda w: np.flatnonzero(np.unpackbits(w.view(np.uint8), bitorder="little"))
        quots, ends = bits(self.occ), bits(self.end)
        return quots, np.maximum(quots, np.concatenate(([0], ends[:-1] + 1))), ends

    def entries(self, first: np.ndarray, last: np.ndarray, counters: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(run, remainder, count) of the given runs."""
        if counters:
            return np_decode(self.values, first, last, self.r)
        size = last - first + 1
        run = np.repeat(np.arange(len(first)), size)
        at = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + np.repeat(first, size)
        key, n = np.unique(run << self.r | self.values[at], return_counts=True)
        return key >> self.r, key & ((1 << self.r) - 1), n

    def counts(self, quot: np.ndarray, rem: np.ndarray, counters: bool) -> np.ndarray:
        """Home bits reject; rank and select give the run of each other probe; only those runs are decoded."""
        out = np.zeros(len(quot), np.int64)
        hit = np.flatnonzero(self.occupied(quot))
        if not len(hit):
            return out
        end, which = np.unique(self.run_end(quot[hit]), return_inverse=True)
        q = np.zeros(len(end), np.int64)
        q[which] = quot[hit]
        start = np.maximum(q, np.where(q > 0, self.run_end(q - 1) + 1, 0))
        run, x, c = self.entries(start, end, counters)
        key, ask = run << self.r | x, which << self.r | rem[hit]
        at = np.minimum(np.searchsorted(key, ask), len(key) - 1)
        out[hit] = np.where(key[at] == ask, c[at], 0)
        return out

    def enumerate(self, counters: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(quotient, remainder, count) in sorted order."""
        quots, first, last = self.runs()
        run, x, c = self.entries(first, last, counters)
        return quots[run], x, c


def packed(shard: int, quot: np.ndarray, rem: np.ndarray, cnt: np.ndarray, r: int, counters: bool) -> pa.Table:
    """The blocks (BLOCKS) of one shard from its fingerprints, sorted by quotient and remainder."""
    if counters:
        values, width = np_encode(rem, cnt, r)
    else:
        values, width = np.repeat(rem, cnt), cnt
    quots, at = np.unique(quot, return_index=True)
    run = np.add.reduceat(width, at) if len(at) else np.zeros(0, np.int64)
    before = np.cumsum(run) - run
    start = before + np.maximum.accumulate(quots - before) if len(at) else before
    end = start + run - 1
    n = int(max(end[-1], quots[-1])) // BLOCK + 1 if len(at) else 0
    slot, occ, ends = np.zeros(n * BLOCK, np.int64), np.zeros(n * BLOCK, bool), np.zeros(n * BLOCK, bool)
    slot[np.repeat(start - before, run) + np.arange(run.sum())] = values
    occ[quots], ends[end] = True, True
    mark = np.arange(n) * BLOCK
    k = np.searchsorted(quots, mark, "right") - 1
    off = np.where(k >= 0, np.maximum(end[np.maximum(k, 0)] - mark, 0), 0) if n else mark
    words = lambda b: np.packbits(b.reshape(-1, BLOCK), axis=1, bitorder="little").view("<i8").ravel()
    remainders: list[bytes] = []
    for part in range(0, n, 4096):
        v = slot.reshape(-1, BLOCK)[part : part + 4096].astype(np.uint64)
        bits = (v[:, :, None] >> np.arange(r, dtype=np.uint64) & np.uint64(1)).astype(np.uint8)
        remainders += [x.tobytes() for x in np.packbits(bits.reshape(len(v), -1), axis=1, bitorder="little")]
    return pa.table({"shard": pa.array(np.full(n, shard, np.int32)), "block": pa.array(np.arange(n)), "offset": pa.array(off.astype(np.int32)), "occupieds": pa.array(words(occ)), "runends": pa.array(words(ends)), "remainders": pa.array(remainders, pa.binary())})


def shard_of(table: pa.Table, r: int) -> PackedShard:
    return PackedShard(table.to_pandas(), r)


def pack(logical: DataFrame, spec: FilterSpec) -> DataFrame:
    """The blocks of a logical filter (fp, cnt): one exchange of fingerprints; a shard is one Arrow group of SHARD_SLOTS or so."""
    r, counters = spec.r, spec.counters

    def one(table: pa.Table) -> pa.Table:
        quot, rem, cnt = (table.column(c).to_numpy() for c in ("quot", "rem", "cnt"))
        by = np.lexsort((rem, quot))
        return packed(table.column("shard")[0].as_py(), quot[by], rem[by], cnt[by], r, counters)

    return split(logical, spec).select("shard", "quot", "rem", "cnt").groupBy("shard").applyInArrow(one, BLOCKS)


def unpack_blocks(blocks: DataFrame, spec: FilterSpec) -> DataFrame:
    """The logical filter (fp, cnt) that packed blocks hold."""
    low, r, counters = spec.q - spec.shard_bits, spec.r, spec.counters

    def unpack(table: pa.Table) -> pa.Table:
        q, x, c = shard_of(table, r).enumerate(counters)
        return pa.table({"fp": pa.array((table.column("shard")[0].as_py() << low | q) << r | x), "cnt": pa.array(c)})

    return blocks.groupBy("shard").applyInArrow(unpack, "fp bigint, cnt bigint")


def sampled_offsets(blocks: DataFrame, spec: FilterSpec) -> DataFrame:
    """(shard, i, offset) of every slot up to the last one used, from the sampled offset of its block and the words between."""
    r = spec.r

    def one(table: pa.Table) -> pa.Table:
        sh = shard_of(table, r)
        quots, _, ends = sh.runs()
        i = np.arange(int(max(ends[-1], quots[-1])) + 1 if len(ends) else 0)
        off = sh.offset_of(i) if len(i) else i
        return pa.table({"shard": pa.array(np.full(len(i), table.column("shard")[0].as_py(), np.int32)), "i": pa.array(i), "offset": pa.array(off.astype(np.int32))})

    return blocks.groupBy("shard").applyInArrow(one, "shard int, i bigint, offset int")


def packed_counts(blocks: DataFrame, probes: DataFrame, spec: FilterSpec) -> DataFrame:
    """probes (fp) with est, answered from packed blocks shard by shard. Null fingerprints get a null."""
    r, counters = spec.r, spec.counters
    p = split(probes.select("fp").filter("fp is not null").distinct(), spec)

    def look(left: pa.Table, right: pa.Table) -> pa.Table:
        quot, rem = (right.column(c).to_numpy() for c in ("quot", "rem"))
        est = shard_of(left, r).counts(quot, rem, counters) if left.num_rows and right.num_rows else np.zeros(right.num_rows, np.int64)
        return pa.table({"fp": right.column("fp"), "est": pa.array(est)})

    got = blocks.groupBy("shard").cogroup(p.select("shard", "quot", "rem", "fp").groupBy("shard")).applyInArrow(look, "fp bigint, est bigint")
    return probes.join(got, "fp", "left")


def merge_blocks(parts: list[DataFrame], spec: FilterSpec) -> DataFrame:
    """Blocks of K filters of one shape as those of their sum, shard by shard."""
    r, counters = spec.r, spec.counters
    every = functools.reduce(DataFrame.unionByName, [b.withColumn("source", F.lit(i)) for i, b in enumerate(parts)])

    def one(table: pa.Table) -> pa.Table:
        source = table.column("source").to_numpy()
        got = [shard_of(table.filter(pa.array(source == i)), r).enumerate(counters) for i in np.unique(source)]
        q, x, c = (np.concatenate(v) for v in zip(*got, strict=True))
        key, at = np.unique(q << r | x, return_inverse=True)
        c = np.bincount(at, c, len(key)).astype(np.int64) if c.sum() < 1 << 52 else summed(at, c, len(key))
        return packed(table.column("shard")[0].as_py(), key >> r, key & ((1 << r) - 1), c, r, counters)

    return every.groupBy("shard").applyInArrow(one, BLOCKS)


def summed(at: np.ndarray, c: np.ndarray, n: int) -> np.ndarray:
    """Exact sums of counts that doubles could not hold."""
    out = np.zeros(n, np.int64)
    np.add.at(out, at, c)
    return out


def delete_from_blocks(blocks: DataFrame, gone: DataFrame, spec: FilterSpec) -> DataFrame:
    """blocks less the counts of a logical filter gone (fp, cnt); counts never fall below nothing."""
    r, counters = spec.r, spec.counters

    def one(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return packed(0, *(np.zeros(0, np.int64),) * 3, r, counters)
        q, x, c = shard_of(left, r).enumerate(counters)
        key = q << r | x
        ask, d = right.column("quot").to_numpy() << r | right.column("rem").to_numpy(), right.column("cnt").to_numpy()
        at = np.minimum(np.searchsorted(key, ask), len(key) - 1)
        hit = key[at] == ask
        c = c.copy()
        c[at[hit]] -= d[hit]
        keep = c > 0
        return packed(left.column("shard")[0].as_py(), q[keep], x[keep], c[keep], r, counters)

    g = split(gone, spec).select("shard", "quot", "rem", "cnt")
    return blocks.groupBy("shard").cogroup(g.groupBy("shard")).applyInArrow(one, BLOCKS)
