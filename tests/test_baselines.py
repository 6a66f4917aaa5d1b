"""Baseline structures without SQL against plain Python: cuckoo, d-left, buffered pages, estimates, keys of parts."""

import collections

import pytest
from pyspark.sql import functions as F

from tally.functions.hashing import canonical, hex_bits, positions
from tally.operators import bloom, sketches
from tally.queries import ORACLES, QUERIES
from test_queries import TABLES, rows

NEW = ["sql_select64", "sql_decode_runs", "sql_pack_unpack", "bits_pdep", "bits_loops_agree", "rs_sampled_offsets", "tally_extremes", "w6_disk_lookups", "epoch_visibility", "native_runtime_filter", "d_left_counts", "d_left_estimates", "cuckoo_kicks", "distinct_estimate", "buffered_bloom_pages", "frequent_words_builtin", "sbf_minimal_increase", "w8_kgram_counts", "w8_kgram_singletons", "w8_acgt_kgrams", "w8_word_grams", "qf_member", "cuckoo_delete", "cuckoo_build", "bloom_bits_member", "io_touches", "cms_counting_filter", "w2_hits", "w5_cuckoo_break", "w10_power_law_counts", "w11_active_set_counts", "w12_first_packets", "tally_composite_key", "bits_select_vector", "cascade_count", "local_then_merge", "tally_delete", "rs_delete", "tally_merge_k4", "tally_insert_weighted", "rs_member_absent"]


@pytest.fixture(scope="module")
def con():
    import duckdb

    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '/root/testdata/sf0.001/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", NEW)
def test_query_equals_sql(spark, data, con, name):
    assert rows(QUERIES[name](spark, data).toArrow()) == rows(con.sql(ORACLES[name]).to_arrow_table())


def test_cuckoo_keeps_or_reports_every_item(spark):
    items = spark.range(3_000).select((F.col("id") % 1_200).alias("k"))
    c = sketches.build_cuckoo(items, "k", shard_bits=2, buckets=256, max_kicks=50)
    n = {r.kind: r["count"] for r in c.groupBy("kind").count().collect()}
    assert n["cell"] + n.get("failed", 0) == 3_000 and c.filter("kicks > 50").isEmpty()
    crowded = sketches.build_cuckoo(spark.range(9).select(F.lit(5).alias("k")), "k", shard_bits=0, buckets=64, max_kicks=30, stop=True)
    f = crowded.filter("kind = 'failed'").first()
    assert (f.arrival, f.kicks) == (8, 30)
    assert sketches.cuckoo_shape(15_000) == (3, 65_536) and sketches.cuckoo_shape(10**9)[0] == 13


def test_d_left_counts_are_those_of_fingerprints(spark):
    items = spark.range(2_000).select((F.col("id") * F.col("id") % 301).alias("k"))
    got = sketches.build_d_left(items, "k").filter("cnt > 0").groupBy("shard", "f").agg(F.sum("cnt").alias("n")).collect()
    want = collections.Counter((r.h >> 57, r.h % 2047 + 1) for r in items.select(hex_bits(canonical("k")).alias("h")).collect())
    assert {(r.shard, r.f): r.n for r in got} == dict(want)


def test_buffered_pages(spark):
    spec = bloom.BloomSpec(40_000, 4)
    items = spark.range(500).select(F.col("id").alias("k"))
    got = {(r.part, r.flush): r.pages for r in bloom.buffered_pages(items, "k", spec, page_bits=1_024, buffer=10).collect()}
    at = collections.defaultdict(list)
    for r in items.select("k", (hex_bits(canonical("k")) % 8).alias("part"), positions(canonical("k"), 4, 40_000).alias("p")).orderBy("k").collect():
        at[r.part].append(r.p)
    want = {(part, i // 10): len({x // 1_024 for p in ps[i : i + 10] for x in p}) for part, ps in at.items() for i in range(0, len(ps), 10)}
    assert got == want


def test_distinct_estimate_is_near(spark, data):
    n = QUERIES["distinct_exact"](spark, data).first().n
    words = QUERIES["exact_counts"](spark, data)
    assert abs(sketches.estimate_distinct(words, "key").first().distinct - n) < 0.08 * n


def test_keys_of_parts_do_not_meet(spark):
    df = spark.createDataFrame([("a|b", "c"), ("a", "b|c"), ("1:a", ""), ("", "1:a"), (None, "x")], "x string, y string")
    keys = [r.k for r in df.select(canonical("x", "y").alias("k")).collect()]
    assert len(set(keys)) == 5 and keys[-1] is None


def test_minimal_increase_never_undercounts():
    keys = [str(i * i % 37) for i in range(400)]
    where = lambda k: [hash((k, j)) % 97 for j in range(3)]
    cells = bloom.minimal_increase(keys, bloom.BloomSpec(97, 3), where)
    plain = collections.Counter(p for k in keys for p in set(where(k)))
    for k, c in collections.Counter(keys).items():
        assert c <= min(cells[p] for p in where(k)) <= min(plain[p] for p in where(k))


def test_minimal_increase_by_slices(spark):
    """The distributed fill against one item after another, in order of keys, slice by slice."""
    spec, n = bloom.BloomSpec(96, 3), 4
    items = spark.range(400).select((F.col("id") * F.col("id") % 37).alias("k"))
    f = bloom.MinimalIncrease.build(items, "k", spec, parts=n)
    at = {r.k: (r.part, r.at) for r in items.select(canonical("k").alias("k")).distinct().select("k", f.part(F.col("k"), n).alias("part"), f.places(F.col("k"), spec, n).alias("at")).collect()}
    want = {}
    for part in range(n):
        keys = sorted(str(i * i % 37) for i in range(400) if at[str(i * i % 37)][0] == part)
        want |= {(part, p): c for p, c in bloom.minimal_increase(keys, bloom.BloomSpec(24, 3), lambda k: at[k][1]).items()}
    assert {(r.part, r.pos): r.cnt for r in f.cells.collect()} == want


def test_d_left_estimates_count_copies(spark):
    items = spark.range(2_000).select((F.col("id") * F.col("id") % 301).alias("k"))
    cells = sketches.build_d_left(items, "k")
    got = {r.k: r.est for r in sketches.d_left_count(cells, items.distinct(), "k").collect()}
    want = collections.Counter(i * i % 301 for i in range(2_000))
    assert all(got[k] >= c for k, c in want.items()) and sum(got[k] == c for k, c in want.items()) > 0.95 * len(want)
    full = sketches.build_d_left(spark.range(200).select(F.col("id").alias("k")), "k", d=1, buckets=1, cells=8, shard_bits=0)
    assert full.agg(F.sum("cnt") + F.sum("failed")).first()[0] == 200 and full.filter("cnt > 0").count() == 8


def test_a_hot_key_breaks_the_cuckoo_filter_alike_when_cut(spark):
    items = spark.range(60).select(F.when(F.col("id") < 40, 3).otherwise(F.col("id")).alias("k"))
    first = lambda df: sketches.build_cuckoo(df, "k", shard_bits=0, buckets=64, max_kicks=30, stop=True).filter("kind = 'failed'").first().arrival
    assert first(items) == first(sketches.until_full(items, "k"))


def test_counting_bloom_after_a_saturated_delete(spark):
    items = spark.createDataFrame([(1,)] * 20 + [(2,)] * 3, "k int")
    f = bloom.CountingBloom.build(items, "k", bloom.BloomSpec(1_000, 3, 4)).delete(items, "k")
    got = {r.k: r.est for r in f.count(spark.createDataFrame([(1,), (2,)], "k int"), "k").collect()}
    assert got[1] == 15 and got[2] == 0
