"""Registered queries on tables larger than the fixtures of the SQL: no size is fixed and no row is left out."""

import pytest

from tally.queries import QUERIES

N, PARTS = 40_000, 6_000


@pytest.fixture(scope="module")
def large(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("large"))
    spark.range(N).selectExpr("id AS o_orderkey").write.parquet(f"{d}/orders.parquet")
    spark.range(3 * PARTS).selectExpr(f"id % {PARTS} AS l_partkey", "id AS l_orderkey", "CAST(1 + id % 7 AS INT) AS l_linenumber").write.parquet(f"{d}/lineitem.parquet")
    return d


@pytest.mark.parametrize("name", ["bloom_fpr", "w3_misses"])
def test_error_bound_holds_on_larger_tables(spark, large, name):
    r = QUERIES[name](spark, large).first()
    assert r.probes == N and r.hits <= 2 * N / 512


def test_counts_stay_near_exact_on_larger_tables(spark, large):
    for name in ("count_error_cbf", "tally_count_present"):
        df = QUERIES[name](spark, large)
        r = df.first() if name == "count_error_cbf" else df.selectExpr("count(*) AS n_keys", "sum(int(est = 3)) AS exact", "min(est - 3) AS least").first()
        assert r.n_keys == PARTS and r.least == 0 and r.exact >= PARTS * (1 - 2 / 512)


def test_cut_of_larger_tables(spark, large):
    r = QUERIES["cfg_load_factor"](spark, large).first()
    assert 0.99 < r.load_factor <= 1
    assert max(x.occupancy for x in QUERIES["occupancy_by_step"](spark, large).collect()) < 0.95
    assert {x.q for x in QUERIES["resize_fpr_unchanged"](spark, large).collect()} == {14, 16, 18}


def test_scalable_bloom_opens_levels_as_needed(spark, large):
    from tally.operators.bloom import Scalable

    found = [r.found for r in QUERIES["scalable_bloom_member"](spark, large).collect()]
    assert len(found) == N and sum(found) <= N / 512
    o = spark.range(N).selectExpr("id AS key", "id AS rank")
    f = Scalable.build(o, "key", "rank", 4000, 1 / 512)
    assert [i for _, i in f.levels] == [0, 1, 2, 3] and f.may_contain(o, "key").filter("NOT found").isEmpty()
    levels = {r.rank: r.level for r in o.select("rank", Scalable.level(o.rank, 4000).alias("level")).collect()}
    assert all(levels[x] == (x // 4000 + 1).bit_length() - 1 for x in levels)


def test_all_ranks_and_all_keys_are_answered(spark, large):
    assert tuple(QUERIES["w2_hits"](spark, large).first()) == (N, N)
    every = {(r.shard, r.n): r.slot for r in QUERIES["bits_select_vector"](spark, large).collect()}
    ranks = {(r.shard, r.rank): r.pos for r in QUERIES["bits_rank_vector"](spark, large).collect()}
    assert every == ranks and len(every) > N / 2


def test_false_first_sightings_enter_the_table(spark):
    from tally.functions.hashing import canonical, positions
    from tally.operators.bloom import BloomSpec
    from tally.operators.sketches import bloom_then_table

    spec = BloomSpec(600, 3)
    df = spark.range(330).selectExpr("IF(id % 11 = 10, id - 5, id * 7 % 330) AS key", "id % 10 AS a", "id AS b")
    cells = {r.key: set(r.at) for r in df.select("key", positions(canonical("key"), spec.k, spec.m).alias("at")).collect()}
    seen, table, counts = set(), set(), {}
    for r in df.orderBy("a", "b").collect():
        if cells[r.key] <= seen:
            table.add(r.key)
        seen |= cells[r.key]
        counts[r.key] = counts.get(r.key, 0) + 1
    got = {r.key: r.cnt for r in bloom_then_table(df, "key", ["a", "b"], spec).collect()}
    assert got == {k: counts[k] for k in table} and 1 in got.values() and max(got.values()) > 1 and len(got) < len(counts)


def test_count_min_as_counting_filter_is_near_exact(spark, large):
    got = QUERIES["cms_counting_filter_counts"](spark, large).collect()
    assert len(got) == 2 * N and all(r.est >= (r.key >= 0) for r in got)
    assert sum(r.est != (r.key >= 0) for r in got) <= 2 * N / 512


def test_cuckoo_break_groups_only_words_ahead_of_the_certain_failure(spark):
    from tally.operators.sketches import build_cuckoo, until_certain

    # 2000 keys of one to three copies in a scattered order, key 01500 with many
    df = spark.range(6000).selectExpr("lpad(CAST(id * 7 % 2000 AS STRING), 5, '0') AS key").union(spark.range(5000).selectExpr("'01500'"))
    few = until_certain(df, "key", shard_bits=1)
    whole, cut = (sorted(map(tuple, build_cuckoo(x, "key", shard_bits=1, buckets=1 << 14, stop=True).collect()), key=str) for x in (df, few))
    assert whole == cut and "failed" in {r[1] for r in whole}
    held = few.groupBy("key").count().collect()
    assert max(r["count"] for r in held) == 9 and few.count() < 6000
