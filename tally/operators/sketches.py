"""Count-min sketch, classic quotient filter, cuckoo and d-left filters, exact tables."""

from __future__ import annotations

import functools
import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tally.functions.hashing import canonical, fingerprint, hex_bits, positions
from tally.operators.bloom import BloomSpec
from tally.operators.layout import split
from tally.plans.spec import FilterSpec


class CountMin:
    """d rows of w counters; the least of a key's d counters never undercounts."""

    def __init__(self, cells: DataFrame, d: int, w: int, counter_bits: int = 62):
        self.cells, self.d, self.w, self.counter_bits = cells, d, w, counter_bits

    @staticmethod
    def shape(eps: float, delta: float) -> tuple[int, int]:
        return math.ceil(math.log(1 / delta)), math.ceil(math.e / eps)

    @classmethod
    def as_counting_filter(cls, df: DataFrame, key: str, n: int, delta: float) -> CountMin:
        """Error below one item of n: exact with probability 1 - delta."""
        return cls.build(df, key, *cls.shape(1 / n, delta))

    @staticmethod
    def places(key: Column, d: int, w: int) -> Column:
        h1, h2 = hex_bits(key), hex_bits(key, 16)
        return F.array(*(F.struct(F.lit(i).alias("d"), ((h1 % w + F.lit(i) * (h2 % w)) % w).alias("w")) for i in range(d)))

    @classmethod
    def build(cls, df: DataFrame, key: str, d: int, w: int, counter_bits: int = 62, sign: int = 1) -> CountMin:
        at = df.filter(F.col(key).isNotNull()).select(F.inline(cls.places(canonical(key), d, w)))
        return cls(at.groupBy("d", "w").agg(F.least(F.count("*") * sign, F.lit((1 << counter_bits) - 1)).alias("cnt")), d, w, counter_bits)

    def estimate(self, probes: DataFrame, key: str) -> DataFrame:
        p = probes.select(F.col(key), F.inline(self.places(canonical(key), self.d, self.w)))
        return p.join(self.cells, ["d", "w"], "left").groupBy(key).agg(F.min(F.coalesce("cnt", F.lit(0).cast("bigint"))).alias("est"))

    def merge(self, *others: CountMin) -> CountMin:
        every = functools.reduce(DataFrame.unionByName, [o.cells for o in (self, *others)])
        return CountMin(every.groupBy("d", "w").agg(F.least(F.sum("cnt"), F.lit((1 << self.counter_bits) - 1)).alias("cnt")).filter("cnt <> 0"), self.d, self.w, self.counter_bits)

    def delete(self, df: DataFrame, key: str) -> CountMin:
        return self.merge(CountMin.build(df, key, self.d, self.w, sign=-1))

    def saturated(self) -> DataFrame:
        return self.cells.filter(F.col("cnt") >= (1 << self.counter_bits) - 1)

    def rebuild(self, df: DataFrame, key: str, counter_bits: int) -> CountMin:
        return CountMin.build(df, key, self.d, self.w, counter_bits)


# -- classic quotient filter: three metadata bits a slot, clusters walked from their start ---------------------


def qf_metadata(runs: DataFrame) -> DataFrame:
    """(shard, slot, occupied, continuation, shifted) of slots in use, from runs with one slot a fingerprint."""
    s = runs.select("shard", "quot", "start", F.explode(F.sequence("start", "run_end")).alias("slot"))
    s = s.select("shard", "slot", (F.col("slot") > F.col("start")).alias("continuation"), (F.col("slot") > F.col("quot")).alias("shifted"))
    home = runs.select("shard", F.col("quot").alias("slot"), F.lit(True).alias("occ"))
    return s.join(home, ["shard", "slot"], "left").select("shard", "slot", F.coalesce("occ", F.lit(False)).alias("occupied"), "continuation", "shifted")


def scan_costs(runs: DataFrame) -> DataFrame:
    """(shard, quot, classic_slots, rank_select_slots): slots a lookup walks, from the cluster's start or in the run only."""
    w = Window.partitionBy("shard").orderBy("quot")
    r = runs.withColumn("new", F.when(F.col("start") == F.lag("run_end").over(w) + 1, 0).otherwise(1)).withColumn("c", F.sum("new").over(w))
    r = r.withColumn("first", F.min("start").over(Window.partitionBy("shard", "c")))
    return r.select("shard", "quot", (F.col("run_end") - F.col("first") + 1).alias("classic_slots"), F.col("width").alias("rank_select_slots"))


def qf_contains(runs: DataFrame, logical: DataFrame, probes: DataFrame, key: str, spec: FilterSpec) -> DataFrame:
    """probes with found, by the three bits alone: from the home slot back to the cluster's start, counting homes on
    the way, then on by as many runs, then along the run. One shard a group; all its probes walk side by side."""
    low = spec.q - spec.shard_bits
    held = split(logical, spec).groupBy("shard").agg(F.sort_array(F.collect_list(F.struct("quot", "rem"))).alias("v"))
    bits = qf_metadata(runs).groupBy("shard").agg(F.collect_list(F.struct("slot", "occupied", "continuation", "shifted")).alias("m"))
    ask = split(probes.select(key, fingerprint(key, p=spec.p, flavour=spec.flavour, seed=spec.seed).alias("fp")), spec)

    def walk(left: pa.Table, right: pa.Table) -> pa.Table:
        n = right.num_rows
        found = np.zeros(n, bool)
        if left.num_rows and n:
            m, v = pd.DataFrame(left.column("m")[0].as_py()), pd.DataFrame(left.column("v")[0].as_py())
            size = int(max(m.slot.max(), 1 << low)) + 2
            occ, con, shi, rem = np.zeros(size, bool), np.zeros(size, bool), np.zeros(size, bool), np.full(size, -1, np.int64)
            m = m.sort_values("slot")
            occ[m.slot], con[m.slot], shi[m.slot] = m.occupied, m.continuation, m.shifted
            rem[m.slot] = v.rem.to_numpy()
            used = rem >= 0
            q, x = (right.column(c).to_numpy() for c in ("quot", "rem"))
            live = np.flatnonzero(occ[q])
            at, runs_ = q[live].copy(), np.zeros(len(live), np.int64)
            while (back := shi[at]).any():  # back to the cluster's start; homes on the way are runs to skip
                at[back] -= 1
                runs_[back] += occ[at[back]]
            while len(go := np.flatnonzero(runs_ > 0)):  # on by one run
                at[go] += 1
                runs_[go] -= ~con[at[go]] & used[at[go]]
            on = np.ones(len(live), bool)
            while on.any():  # along the run
                hit = on & (rem[at] == x[live])
                found[live[hit]] = True
                at[on] += 1
                on &= ~hit & con[at] & used[at]
        return pa.table({key: right.column(key), "found": pa.array(found)})

    kind = f"{key} {dict(probes.dtypes)[key]}, found boolean"
    return held.join(bits, "shard").groupBy("shard").cogroup(ask.groupBy("shard")).applyInArrow(walk, kind)


def cuckoo_shape(n: int) -> tuple[int, int]:
    """(shard_bits, buckets) for n items: eight shards of 65,536 buckets of four, and more shards from a million items on."""
    return 3 + max(0, math.ceil(math.log2(max(n, 1) / 1_000_000))), 1 << 16


def cuckoo_delete(cells: DataFrame, gone: DataFrame, key: str, shard_bits: int = 3, buckets: int = 4096, f_bits: int = 12) -> DataFrame:
    """cells (kind cell) less one copy of the fingerprint in either bucket for each row of gone."""
    h = hex_bits(canonical(key))
    f, b = (h % F.lit((1 << f_bits) - 1)) + 1, F.shiftright(h, f_bits) % buckets
    pair = lambda b, f: F.least(b, b.bitwiseXOR((f * 0x5BD1E995 + 0x1B873593) % buckets))
    d = gone.select(F.shiftright(h, 60 - shard_bits).cast("int").alias("shard"), f.alias("f"), pair(b, f).alias("pair")).groupBy("shard", "f", "pair").agg(F.count("*").alias("d"))
    c = cells.filter("kind = 'cell'").withColumn("pair", pair(F.col("bucket").cast("bigint"), F.col("f")))
    # at most two buckets of cells share a pair and a fingerprint
    c = c.withColumn("i", F.row_number().over(Window.partitionBy("shard", "f", "pair").orderBy("bucket", "lane")))
    return c.join(d, ["shard", "f", "pair"], "left").filter("i > coalesce(d, 0)").select(cells.columns)


# -- filters whose insertion is sequential: one shard a group ---------------------------------------------------


def build_cuckoo(df: DataFrame, key: str, shard_bits: int = 3, buckets: int = 4096, lanes: int = 4, f_bits: int = 12, max_kicks: int = 500, seed: int = 1, stop: bool = False) -> DataFrame:
    """(shard, kind, bucket, lane, f, arrival, kicks): stored fingerprints (kind cell), and inserts that failed (kind failed).

    Partial-key hashing: the other bucket is bucket xor hash(f). Rows arrive by key order in each shard;
    stop ends a shard at its first failure.
    """
    h = hex_bits(canonical(key))
    rows = df.select(F.shiftright(h, 60 - shard_bits).cast("int").alias("shard"), h.alias("h"), F.col(key).cast("string").alias("k"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        rng = np.random.default_rng(seed)
        table = np.zeros((buckets, lanes), np.int64)
        out, kicked = [], {}
        for i, v in enumerate(pdf.sort_values(["k"]).h.to_numpy()):
            f = int(v % ((1 << f_bits) - 1)) + 1
            b = int(v >> f_bits) % buckets
            jump = lambda x: (x * 0x5BD1E995 + 0x1B873593) % buckets
            other = b ^ jump(f)
            n, placed = 0, False
            for at in (b, other % buckets):
                free = np.flatnonzero(table[at] == 0)
                if len(free):
                    table[at, free[0]] = f
                    placed = True
                    break
            at = other % buckets
            while not placed and n < max_kicks:
                lane = int(rng.integers(lanes))
                f, table[at, lane] = int(table[at, lane]), f
                at = (at ^ jump(f)) % buckets
                n += 1
                free = np.flatnonzero(table[at] == 0)
                if len(free):
                    table[at, free[0]] = f
                    placed = True
            kicked[n] = kicked.get(n, 0) + 1
            if not placed:
                out.append(("failed", -1, -1, f, i, n))
                if stop:
                    break
        b, lane = np.nonzero(table)
        out += [("cell", int(x), int(y), int(table[x, y]), -1, 0) for x, y in zip(b, lane, strict=True)]
        return pd.DataFrame(out, columns=["kind", "bucket", "lane", "f", "arrival", "kicks"]).assign(shard=int(pdf.shard.iloc[0]))[["shard", "kind", "bucket", "lane", "f", "arrival", "kicks"]]

    return rows.groupBy("shard").applyInPandas(run, "shard int, kind string, bucket int, lane int, f bigint, arrival bigint, kicks bigint")


def cuckoo_contains(cells: DataFrame, probes: DataFrame, key: str, shard_bits: int = 3, buckets: int = 4096, f_bits: int = 12) -> DataFrame:
    """probes with found, from the two buckets of each."""
    h = hex_bits(canonical(key))
    f = (h % F.lit((1 << f_bits) - 1)) + 1
    b = F.shiftright(h, f_bits) % buckets
    jump = (f * 0x5BD1E995 + 0x1B873593) % buckets
    p = probes.select(key, F.shiftright(h, 60 - shard_bits).cast("int").alias("shard"), f.alias("f"), F.explode(F.array(b, b.bitwiseXOR(jump))).alias("bucket"))
    hit = p.join(cells.filter("kind = 'cell'").select("shard", "bucket", "f").distinct().withColumn("on", F.lit(1)), ["shard", "bucket", "f"], "left")
    return hit.groupBy(key).agg(F.max(F.coalesce("on", F.lit(0)) > 0).alias("found"))


def d_left_shape(n: int) -> int:
    """shard_bits for n keys: eight shards, and more from 100,000 keys on (a shard has 32,768 cells)."""
    return 3 + max(0, math.ceil(math.log2(max(n, 1) / 100_000)))


def _d_left_places(key: Column, d: int, buckets: int, f_bits: int) -> tuple[Column, Column]:
    """Fingerprint of a key, and its bucket in each of the d tables."""
    h = hex_bits(key)
    f = h % ((1 << f_bits) - 1) + 1
    return f, F.array(*((F.call_function("div", h, F.lit(i * 7919 + 1).cast("bigint")) + f * i) % buckets for i in range(d)))


def build_d_left(df: DataFrame, key: str, d: int = 4, buckets: int = 1024, cells: int = 8, f_bits: int = 11, shard_bits: int = 3) -> DataFrame:
    """(shard, table, bucket, f, cnt, failed): counters beside fingerprints; the emptiest of d buckets takes a new one, the leftmost on ties.

    Keys come in order, all copies of one together, so a shard's task sees each distinct key once with its
    count. Copies of a key that finds its buckets full are counted as failed (table -1).
    """
    one = df.filter(F.col(key).isNotNull()).select(canonical(key).alias("k")).groupBy("k").agg(F.count("*").alias("c"))
    f, where = _d_left_places(F.col("k"), d, buckets, f_bits)
    rows = one.select(F.shiftright(hex_bits(F.col("k")), 60 - shard_bits).cast("int").alias("shard"), "k", "c", f.alias("f"), where.alias("at"))

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("k")
        held: list[dict[int, dict[int, int]]] = [{} for _ in range(d)]
        failed = 0
        for f, at, c in zip(table.column("f").to_pylist(), table.column("at").to_pylist(), table.column("c").to_pylist(), strict=True):
            mine = next((i for i in range(d) if f in held[i].get(at[i], ())), None)
            if mine is None:
                mine = min(range(d), key=lambda i: (len(held[i].get(at[i], ())), i))
                if len(held[mine].get(at[mine], ())) >= cells:
                    failed += c
                    continue
            slot = held[mine].setdefault(at[mine], {})
            slot[f] = slot.get(f, 0) + c
        out = [(i, b, f, c, 0) for i in range(d) for b, s in held[i].items() for f, c in s.items()] + [(-1, -1, -1, 0, failed)]
        shard = table.column("shard")[0].as_py()
        kinds = {"shard": pa.int32(), "table": pa.int32(), "bucket": pa.int32(), "f": pa.int64(), "cnt": pa.int64(), "failed": pa.int64()}
        return pa.table([pa.array(v, t) for v, t in zip(zip(*((shard, *o) for o in out), strict=True), kinds.values(), strict=True)], names=list(kinds))

    return rows.groupBy("shard").applyInArrow(run, "shard int, table int, bucket int, f bigint, cnt bigint, failed bigint")


def d_left_count(cells: DataFrame, probes: DataFrame, key: str, d: int = 4, buckets: int = 1024, f_bits: int = 11, shard_bits: int = 3) -> DataFrame:
    """probes (distinct keys) with est: the counters of their fingerprint in all d buckets, which never are too low where nothing failed."""
    f, where = _d_left_places(canonical(key), d, buckets, f_bits)
    p = probes.select(key, F.shiftright(hex_bits(canonical(key)), 60 - shard_bits).cast("int").alias("shard"), f.alias("f"), F.posexplode(where).alias("table", "bucket"))
    got = cells.filter("table >= 0").select("shard", "table", F.col("bucket").cast("bigint").alias("bucket"), "f", "cnt")
    return p.join(got, ["shard", "table", "bucket", "f"], "left").groupBy(key).agg(F.sum(F.coalesce("cnt", F.lit(0))).alias("est"))


def until_full(df: DataFrame, key: str, most: int = 8) -> DataFrame:
    """df's keys with most + 1 copies each at most: more cannot matter to a cuckoo filter that stops at its first
    failure, since most copies fill both buckets of a key. A hot key then is a few rows."""
    n = df.filter(F.col(key).isNotNull()).groupBy(key).agg(F.count("*").alias("n"))
    return n.select(F.explode(F.array_repeat(key, F.least("n", F.lit(most + 1)).cast("int"))).alias(key))


def until_certain(df: DataFrame, key: str, shard_bits: int = 3, most: int = 8) -> DataFrame:
    """df's keys as far as a cuckoo filter of these shards takes them in order of keys before it must fail: up to the
    first key of each shard with more than ``most`` copies, and most + 1 copies of it. Shards without one keep all."""
    order = F.col(key).cast("string")
    n = df.filter(F.col(key).isNotNull()).groupBy(key).agg(F.count("*").alias("n"))
    n = n.withColumn("shard", F.shiftright(hex_bits(canonical(key)), 60 - shard_bits).cast("int"))
    last = n.filter(F.col("n") > most).groupBy("shard").agg(F.min(order).alias("last"))
    n = n.join(F.broadcast(last), "shard", "left").filter(F.col("last").isNull() | (order <= F.col("last")))
    return n.select(F.explode(F.array_repeat(key, F.least("n", F.lit(most + 1)).cast("int"))).alias(key))


def over_copies(df: DataFrame, key: str, most: int = 8) -> DataFrame:
    """Keys with more copies than the two buckets of a cuckoo filter can take."""
    return df.groupBy(key).agg(F.count("*").alias("copies")).filter(F.col("copies") > most)


# -- exact references ----------------------------------------------------------------------------------------


def exact_counts(df: DataFrame, key: str) -> DataFrame:
    return df.filter(F.col(key).isNotNull()).groupBy(key).agg(F.count("*").alias("cnt"))


def bloom_then_table(df: DataFrame, key: str, order: list[str], spec: BloomSpec) -> DataFrame:
    """(key, cnt): the table of keys that a Bloom filter had seen before, with exact counts.

    A key enters when it arrives again, or when first arrivals before its own have already set all its cells;
    the filter keeps the other single keys out. A cell is set by the least first arrival of its keys.
    """
    keys = df.filter(F.col(key).isNotNull()).groupBy(key).agg(F.min(F.struct(*order)).alias("came"), F.count("*").alias("cnt"))
    at = keys.select(key, "came", "cnt", F.explode(F.array_distinct(positions(canonical(key), spec.k, spec.m))).alias("pos"))
    cells = at.groupBy("pos").agg(F.min("came").alias("set"))
    single = at.filter("cnt = 1").join(cells, "pos").groupBy(key, "cnt").agg(F.every(F.col("set") < F.col("came")).alias("known"))
    return keys.filter("cnt > 1").select(key, "cnt").unionByName(single.filter("known").select(key, "cnt"))


def estimate_distinct(df: DataFrame, key: str, rsd: float = 0.02) -> DataFrame:
    return df.agg(F.approx_count_distinct(key, rsd).alias("distinct"))
