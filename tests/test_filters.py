"""Filters against plain Python references: codec, placement, packed lookups, operation sequences, formulas."""

import collections
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tally.functions import bits, codec
from tally.operators import layout
from tally.operators.filters import RankSelectFilter, TallyFilter, clusters
from tally.plans import space
from tally.plans.spec import FilterSpec, spec_for

SPEC = FilterSpec(14, 8, 2, "md5_60")


@pytest.mark.parametrize("r", [2, 3, 4, 5, 6])
def test_codec_round_trip_is_exhaustive(r):
    for x in range(1 << r):
        for c in range(1, 400 if r > 3 else 2000):
            v = codec.encode(x, c, r)
            assert codec.decode(v, r) == [(x, c)]
            # counters never cost more than copies, but for one case
            assert len(v) <= c or (x, c) == (1, 3)
    assert len(codec.encode(1, 3, r)) == (4 if r > 0 else 3)


def test_mixed_runs_decode():
    rng = random.Random(1)
    for _ in range(2000):
        r = rng.choice([2, 3, 4, 5])
        rems = sorted(rng.sample(range(1 << r), rng.randint(1, 1 << r)))
        want = [(x, rng.choice([1, 2, 3, 4, 7, 50, 10**6])) for x in rems]
        assert codec.decode([v for x, c in want for v in codec.encode(x, c, r)], r) == want


def test_worked_run():
    assert [codec.encode(x, c, 4) for x, c in ((0, 5), (3, 7), (8, 9))] == [[0, 2, 0, 0], [3, 0, 6, 3], [8, 7, 8]]


def test_column_codec_equals_plain(spark):
    rows = [(x, c) for x in range(8) for c in (1, 2, 3, 4, 5, 9, 10, 100, 12345, 10**9)]
    df = spark.createDataFrame(rows, "x bigint, c bigint").select("x", "c", codec.encode_count(F.col("x"), F.col("c"), 3).alias("v"), codec.count_slots(F.col("x"), F.col("c"), 3).alias("n"))
    for r in df.collect():
        assert list(r.v) == codec.encode(r.x, r.c, 3) and r.n == len(r.v)


def test_rank_select_words(spark):
    rng = random.Random(2)
    words = [0, 1, -(1 << 63), -1, 0x5555555555555555] + [rng.getrandbits(63) for _ in range(10)]
    rows = [(w, i) for w in words for i in (0, 1, 5, 31, 32, 63)]
    df = spark.createDataFrame(rows, "v bigint, i int")
    v, i = F.col("v"), F.col("i")
    for r in df.select("v", "i", bits.rank64(v, i).alias("r"), bits.rank64_loop(v, i).alias("rl"), bits.select64(v, i).alias("s"), bits.select64_array(v, i).alias("sa"), bits.select64_loop(v, i).alias("sl"), bits.tzcnt64(v).alias("z")).collect():
        u = r.v & (1 << 64) - 1
        ones = [b for b in range(64) if u >> b & 1]
        sel = -1 if r.i <= 0 else ones[r.i - 1] if r.i <= len(ones) else 64
        assert r.r == r.rl == sum(b <= r.i for b in ones) and r.s == r.sa == r.sl == sel
        assert r.z == (ones[0] if ones else 64)
        assert bits.np_rank(np.array([u], np.uint64), np.array([r.i]))[0] == r.r
        assert bits.np_select(np.array([u], np.uint64), np.array([r.i]))[0] == sel
    assert bits.np_pdep(0b101, 0b11010) == 0b10010


def insert_one_by_one(fps, low, r):
    """Textbook insertion: keep runs sorted, shift right to the next free slot. Returns slot -> (quotient, remainder)."""
    runs = collections.defaultdict(list)
    for f in fps:
        runs[f >> r].append(f & (1 << r) - 1)
    at, out = 0, {}
    for q in sorted(runs):
        at = max(at, q)
        for x in sorted(runs[q]):
            out[at] = (q, x)
            at += 1
    return out


def test_placement_equals_sequential_insertion(spark):
    rng = random.Random(3)
    spec = FilterSpec(10, 6, 0, "md5_60", counters=False)
    fps = [min(1023, int(rng.gauss(400, 150)) % 1024) for _ in range(55)]
    df = spark.createDataFrame([(f, c) for f, c in collections.Counter(fps).items()], "fp bigint, cnt bigint")
    got = {r.slot: (r.quot, r.value) for r in layout.slots(df, spec).collect()}
    assert got == insert_one_by_one(fps, 6, 4)
    f = RankSelectFilter(df, spec)
    used = sorted(got)
    want = collections.Counter()
    start = used[0]
    for a, b in zip(used, used[1:] + [-2]):
        if b != a + 1:
            want[a - start + 1] += 1
            start = b
    assert want == collections.Counter(r.length for r in clusters(f.runs()).collect())


def test_array_codec_equals_plain():
    rng = random.Random(5)
    for r in (2, 3, 5, 9):
        runs = []
        for _ in range(300):
            rems = sorted(rng.sample(range(1 << r), rng.randint(1, min(6, 1 << r))))
            runs.append([(x, rng.choice([1, 1, 2, 3, 4, 5, 9, 77, 10**4, 10**9, 10**15])) for x in rems])
        flat = [e for run in runs for e in run]
        values, width = codec.np_encode(np.array([x for x, _ in flat]), np.array([c for _, c in flat]), r)
        assert values.tolist() == [v for x, c in flat for v in codec.encode(x, c, r)]
        size = [sum(len(codec.encode(x, c, r)) for x, c in run) for run in runs]
        last = np.cumsum(size) - 1
        run, x, c = codec.np_decode(values, last - np.array(size) + 1, last, r)
        assert list(zip(run.tolist(), x.tolist(), c.tolist(), strict=True)) == [(i, *e) for i, e_ in enumerate(runs) for e in e_]


@pytest.mark.parametrize("counters", [True, False])
def test_packed_filters_change_like_counters(spark, counters):
    """Insert, delete, merge, resize and probes on blocks, against a counter of fingerprints."""
    from tally.operators.packed import PackedFilter

    spec = FilterSpec(14, 8, 2, "md5_60", counters=counters)
    keys = lambda n, a, b: spark.range(n).select((F.col("id") * F.col("id") % a + b).alias("k"))
    one, two, three = keys(700, 97, 0), keys(500, 211, 50), keys(300, 31, 400)
    fp = lambda df: collections.Counter(r.fp for r in df.select(TallyFilter.fp("k", spec).alias("fp")).collect())
    shown = lambda f: {r.fp: r.cnt for r in layout.unpack_blocks(f.blocks, f.spec).collect()}
    f = PackedFilter.build(one, "k", spec)
    both = f.insert(two, "k")
    assert shown(f) == fp(one) and shown(both) == fp(one) + fp(two)
    assert shown(f.merge(PackedFilter.build(two, "k", spec.resized(9)), PackedFilter.build(three, "k", spec))) == fp(one) + fp(two) + fp(three)
    assert shown(both.delete(two, "k")) == fp(one) and shown(f.delete(two, "k")) == fp(one) - fp(two)
    assert shown(both.resize(10)) == shown(both) and both.resize(10).spec.q == 10
    # by windows the same blocks come out
    w = layout.pack_blocks(both.logical().slots(), spec)
    assert {tuple(r) for r in w.collect()} == {tuple(r) for r in both.blocks.collect()}
    have = fp(one) + fp(two)
    for r in both.count(spark.range(-50, 600).select(F.col("id").alias("k")), "k").collect():
        assert r.est == have[r.fp]
    assert both.delete(one, "k").delete(two, "k").blocks.isEmpty()


def test_extremes_one_key_and_no_repeats(spark):
    """All items alike, and no two alike: both ends of the space bound."""
    n = 4_000
    spec = spec_for(n)
    same = TallyFilter.build(spark.range(n).select(F.lit(7).alias("k")), "k", spec).stats().first()
    assert (same.distinct_fps, same.total, same.max_cnt) == (1, n, n) and same.slots_used <= 6
    apart = TallyFilter.build(spark.range(n), "id", spec).stats().first()
    assert apart.total == n and apart.slots_used == apart.distinct_fps + (apart.total - apart.distinct_fps) and apart.max_cnt <= 3


def test_grown_filters_get_more_shards():
    s = spec_for(10**6)
    assert (s.q, s.shard_bits) == (21, 1) and s.resized(27).shard_bits == 7 and s.with_slots(10**9).shard_bits == 7
    assert all(x.q - x.shard_bits <= 20 for x in (s, s.resized(27), s.with_slots(10**9)))


@pytest.mark.parametrize("kind", [TallyFilter, RankSelectFilter])
def test_packed_equals_logical_and_offsets(spark, kind):
    items = spark.range(900).select((F.col("id") * F.col("id") % 211).alias("k"))
    f = kind.build(items, "k", SPEC)
    probes = spark.range(-300, 300).select(F.col("id").alias("k"))
    a = {r.k: r.est for r in f.count(probes, "k").collect()}
    b = {r.k: r.est for r in f.count(probes, "k", how="packed").collect()}
    assert a == b and max(a.values()) > 1
    assert {(r.fp, r.cnt) for r in layout.unpack_blocks(f.blocks(), f.spec).collect()} == {(r.fp, r.cnt) for r in f.logical.collect()}
    runs = f.runs().toPandas()
    for shard, part in f.blocks().toPandas().groupby("shard"):
        p = layout.PackedShard(part, f.spec.r)
        mine = runs[runs.shard == shard].sort_values("quot")
        top = int(mine.run_end.max())
        i = np.arange(min(top, 64 * len(part) - 1))
        ends = [mine[mine.quot <= x].run_end.max() if (mine.quot <= x).any() else -1 for x in i]
        assert (p.offset_of(i) == np.maximum(np.array(ends) - i, 0)).all()


def test_block_size():
    # 64 values of r bits, two words, and one byte of offset
    assert len(layout.pack_bits(np.zeros(64, np.int64), 9)) * 8 + 128 + 8 == 64 * (9 + 2) + 8


def test_operation_sequences_match_a_counter(spark):
    rng = random.Random(4)
    f, ref = TallyFilter.build(spark.createDataFrame([], "k bigint"), "k", SPEC), collections.Counter()

    def fps(keys):
        return [r.fp for r in f.probe(spark.createDataFrame([(k,) for k in keys], "k bigint"), "k").collect()]

    for step in range(6):
        keys = [rng.randint(0, 40) for _ in range(60)]
        df = spark.createDataFrame([(k,) for k in keys], "k bigint")
        if step % 3 == 2:
            f = f.delete(df, "k")
            ref -= collections.Counter(fps(keys))
        else:
            f = f.insert(df, "k")
            ref += collections.Counter(fps(keys))
        f = f.resize(6 + step % 3)
        f = TallyFilter(spark.createDataFrame(f.logical.collect(), "fp bigint, cnt bigint"), f.spec)
        assert {r.fp: r.cnt for r in f.logical.collect()} == {k: v for k, v in ref.items() if v > 0}


def test_never_undercounts_and_nulls(spark):
    df = spark.createDataFrame([(None,), (1,), (1,), (2,)], "k bigint")
    f = TallyFilter.build(df, "k", SPEC)
    got = {r.k: r.est for r in f.count(df.distinct(), "k").collect()}
    assert got[None] is None and got[1] >= 2 and got[2] >= 1
    with pytest.raises(ValueError):
        f.delete(spark.createDataFrame([(77,)], "k bigint"), "k", "error")
    with pytest.raises(ValueError):
        FilterSpec(10, 9)


def test_merge_is_associative(spark):
    parts = [spark.range(i * 50, i * 50 + 120).select((F.col("id") % 90).alias("k")) for i in range(4)]
    fs = [TallyFilter.build(p, "k", SPEC) for p in parts]
    rows = lambda f: {(r.fp, r.cnt) for r in f.logical.collect()}
    assert rows(fs[0].merge(*fs[1:])) == rows(fs[3].merge(fs[2].merge(fs[1].merge(fs[0]))))


def test_published_space(spark):
    t = {(r.structure, r.bits): r.bits_per_element for r in space.space_table(spark).collect()}
    assert [round(t[s, 9], 3) for s in ("bloom", "cuckoo", "rank_select")] == [12.984, 12.632, 11.711]
    assert t["rank_select", 5] > t["bloom", 5] and t["rank_select", 6] < t["bloom", 6]
    assert all(t["rank_select", b] - t["bloom", b] <= 1.55 for b in range(2, 21))
    assert [spec_for(15_000, 1 / 512).p, spec_for(10**12, 1 / 512).p] == [23, 49]
    assert max(r.tally_ratio for r in space.overestimate(spark, doublings=1).collect()) <= 1.11


def test_store_round_trip(spark, tmp_path):
    from tally.sources import store

    f = TallyFilter.build(spark.range(500).select((F.col("id") % 60).alias("k")), "k", SPEC)
    store.save(f, str(tmp_path / "f"))
    g = store.load(spark, str(tmp_path / "f"))
    assert g.spec == f.spec and sorted(g.logical.collect()) == sorted(f.logical.collect())


def test_no_python_in_build_and_one_exchange(spark):
    plan = TallyFilter.build(spark.range(1000), "id", FilterSpec(20, 12, 2)).logical._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "Python" not in plan
