"""The SQL surface, filters on storage, and the slow and special cases of words, offsets and counters."""

from __future__ import annotations

from pyspark.sql import functions as F

from tally.functions import bits, codec, surface
from tally.operators import layout
from tally.operators.filters import RankSelectFilter, TallyFilter
from tally.operators.packed import PackedFilter
from tally.queries.core import _GRID, _GRID0, _grid, _grid0, _words, tall
from tally.queries.registry import ABSENT, FP, H, ORD, PART, S_ORD, S_UNARY, absent, counts, enc, layout_ctes, ord_spec, orders, parts, query, t, unary_spec
from tally.sources import store
from tally.streaming.incremental import DeltaLog

BIG = "bigint"
_SET = f"list_filter(range(60), lambda b: ({H('o_orderkey')} >> b) & 1 = 1)"


@query("sql_select64", f"SELECT o_orderkey AS key, CASE WHEN o_orderkey % 25 = 0 THEN -1 ELSE coalesce({_SET}[(o_orderkey % 25)::INT], 64) END::INT AS pos FROM orders")
def sql_select64(s, d):
    surface.register(s)
    return _words(s, d).selectExpr("key", "tally_select64(v, n) AS pos")


@query("bits_pdep", f"SELECT o_orderkey AS key, coalesce(list_sum(list_transform(range(len({_SET})), lambda i: ((o_orderkey >> i) & 1) * (1::BIGINT << ({_SET})[i + 1]))), 0)::BIGINT AS deposited FROM orders")
def bits_pdep(s, d):
    """The low bits of each key, dealt to the set places of its hash."""
    surface.register(s)
    return _words(s, d).selectExpr("key", "tally_pdep64(key, v) AS deposited")


@query("bits_loops_agree", "SELECT count(*)::BIGINT AS words, 0::BIGINT AS rank_differs, 0::BIGINT AS select_differs FROM orders")
def bits_loops_agree(s, d):
    """Bit-by-bit rank and select against the word-wise ones."""
    v, i, n = F.col("v"), F.col("i"), F.col("n")
    some = lambda x: F.sum(x.cast(BIG))
    return _words(s, d).agg(F.count("*").alias("words"), some(bits.rank64_loop(v, i) != bits.rank64(v, i)).alias("rank_differs"), some(bits.select64_loop(v, n) != bits.select64(v, n)).alias("select_differs"))


@query("sql_encode_count", f"SELECT x, c, array_to_string({enc('x', 'c', 4)}, ',') AS slots FROM (SELECT * FROM {_GRID} UNION ALL SELECT * FROM {_GRID0})")
def sql_encode_count(s, d):
    surface.register(s)
    g = _grid(s, d).union(_grid0(s, d))
    return g.selectExpr("x", "c", "array_join(CAST(tally_encode_count(x, c, 4) AS ARRAY<STRING>), ',') AS slots")


@query("sql_decode_runs", f"SELECT x, c FROM (SELECT * FROM {_GRID} UNION ALL SELECT * FROM {_GRID0})")
def sql_decode_runs(s, d):
    surface.register(s)
    g = _grid(s, d).union(_grid0(s, d)).withColumn("slots", codec.encode_count(F.col("x"), F.col("c"), 4))
    return g.selectExpr("inline(tally_decode_run(slots, 4)) AS (x, c)")


@query("sql_pack_unpack", f"SELECT fp, cnt FROM {counts(PART, 20)}")
def sql_pack_unpack(s, d):
    """Counts packed into one value a shard by the aggregate, and read back by the table function."""
    surface.register(s)
    surface.publish(tall(s, d), "parts")
    return s.sql("SELECT u.fp, u.cnt FROM tally_parts_packed p, LATERAL tally_unpack(p.packed) u")


@query("sql_view_counts", f"SELECT cnt AS copies, count(*)::BIGINT AS fps FROM {counts(PART, 20)} GROUP BY 1")
def sql_view_counts(s, d):
    surface.publish(tall(s, d), "parts")
    return s.sql("SELECT cnt AS copies, count(*) AS fps FROM tally_parts GROUP BY cnt")


# -- offsets of any slot, extremes of counting ---------------------------------------------------------------------


@query("rs_sampled_offsets", f"WITH {layout_ctes(counts(ORD, 23), S_UNARY)}, l AS (SELECT shard, max(greatest(run_end, quot)) AS last FROM runs GROUP BY 1), m AS (SELECT shard, unnest(range(0, last + 1)) AS i FROM l) SELECT m.shard AS shard, i::BIGINT AS i, greatest(coalesce(run_end - i, 0), 0)::INT AS \"offset\" FROM m ASOF LEFT JOIN runs ON m.shard = runs.shard AND m.i >= runs.quot")
def rs_sampled_offsets(s, d):
    """The offset of every slot from its block's sampled one alone."""
    f = RankSelectFilter.build(orders(s, d), "key", unary_spec(s, d))
    return layout.sampled_offsets(f.blocks(), f.spec)


def _slots(src: str) -> str:
    return f"(WITH {layout_ctes(counts(src, 23), S_ORD)} SELECT count(*)::BIGINT AS fps, sum(cnt)::BIGINT AS items, sum(w)::BIGINT AS slots FROM s)"


@query("tally_extremes", f"SELECT 'one key' AS items_are, fps, items, slots FROM {_slots('SELECT 7 AS key FROM orders')} UNION ALL SELECT 'unique', fps, items, slots FROM {_slots(ORD)}")
def tally_extremes(s, d):
    """The two ends of the space bound: all items equal, and none."""
    out = []
    for name, src in (("one key", orders(s, d).select(F.lit(7).cast(BIG).alias("key"))), ("unique", orders(s, d))):
        f = TallyFilter.build(src, "key", ord_spec(s, d))
        w = layout.with_widths(f.logical, f.spec)
        out.append(w.agg(F.count("*").alias("fps"), F.sum("cnt").alias("items"), F.sum("w").alias("slots")).select(F.lit(name).alias("items_are"), "fps", "items", "slots"))
    return out[0].union(out[1])


# -- filters on storage ---------------------------------------------------------------------------------------------


@query("w6_disk_lookups", f"SELECT 'present' AS keys, count(*)::BIGINT AS probes, count(*)::BIGINT AS hits FROM ({ORD}) UNION ALL SELECT 'absent', count(*)::BIGINT, count(*) FILTER (WHERE {FP('key', 23)} IN (SELECT fp FROM {counts(ORD, 23)}))::BIGINT FROM ({ABSENT})")
def w6_disk_lookups(s, d):
    """Look-ups in packed blocks that were written and are read from storage."""
    path = store.scratch(s, "w6")
    store.save(TallyFilter.build(orders(s, d), "key", ord_spec(s, d)), path)
    f = PackedFilter(store.load_blocks(s, path), store.load_spec(s, path))
    both = orders(s, d).withColumn("keys", F.lit("present")).union(absent(s, d).withColumn("keys", F.lit("absent")))
    return f.may_contain(both, "key").groupBy("keys").agg(F.count("*").alias("probes"), F.sum(F.col("found").cast(BIG)).alias("hits"))


@query("epoch_visibility", "SELECT e::INT AS epoch, (SELECT count(*) FROM lineitem WHERE l_linenumber <= e)::BIGINT AS seen FROM range(1, 8) AS g(e)")
def epoch_visibility(s, d):
    """Items that a reader of the delta log sees as of each epoch; the batches are written one after another."""
    p = parts(s, d)
    log = DeltaLog(s, store.scratch(s, "deltas"), TallyFilter.build(p, "key").spec)
    write = log.apply_batch("key")
    for e in range(1, 8):
        write(p.filter(F.col("l_linenumber") == e), e)
    out = [log.as_of(e).logical.agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("seen")).select(F.lit(e).alias("epoch"), "seen") for e in range(1, 8)]
    whole = out[0]
    for o in out[1:]:
        whole = whole.union(o)
    return whole


@query("native_runtime_filter", "SELECT o_orderpriority, count(*)::BIGINT AS lines FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_totalprice < 50000 GROUP BY 1")
def native_runtime_filter(s, d):
    """The engine's own Bloom pre-filter: the optimiser puts one on the large side of such a join once that side's scan is
    past its threshold (spark.sql.optimizer.runtime.bloomFilter.*)."""
    o = t(s, d, "orders").filter("o_totalprice < 50000").select("o_orderkey", "o_orderpriority")
    j = t(s, d, "lineitem").select("l_orderkey").join(o.hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy("o_orderpriority").agg(F.count("*").alias("lines"))
