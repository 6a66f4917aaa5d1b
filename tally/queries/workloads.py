"""The experiment workloads over the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from tally.operators import kgrams
from tally.operators.filters import RankSelectFilter, TallyFilter, prefilter_join
from tally.operators.layout import place, split
from tally.operators.packed import PackedFilter
from tally.operators.sketches import build_cuckoo, scan_costs, until_certain
from tally.operators.supergrams import gram_filter
from tally.plans.spec import FilterSpec
from tally.queries.registry import ABSENT, FP, H, LORD, ORD, PART, S_ORD, S_PART, S_UNARY, S_WORD, WORDS, absent, counts, doc_words, layout_ctes, lorders, ord_spec, orders, part_spec, parts, query, sized, t, unary_spec, word_spec
from tally.sources import generators
from tally.streaming import monitor

BIG = "bigint"
S_GRAM = FilterSpec(36, 22, 4, "md5_60")
#: Grams counted by 60 bits of the fast hash: among 2^24 grams two share one with a chance of one in 8000, so SQL counts the grams themselves.
S_WIDE = FilterSpec(60, 22, 4)
#: The same with three bits more, its shards by minimizers.
S_STRETCH = FilterSpec(63, 22, 16)


@query("w1_step_occupancy", f"WITH a AS (SELECT key, {FP('key', 23)} AS fp, (key * 20) // (SELECT count(*) FROM orders) AS step FROM ({ORD})) SELECT g.step::INT AS step, count(DISTINCT fp)::BIGINT AS stored FROM range(20) AS g(step) JOIN a ON a.step <= g.step GROUP BY g.step")
def w1_step_occupancy(s, d):
    o = orders(s, d)
    n = o.count()
    f = TallyFilter(None, ord_spec(s, d)).probe(o, "key").withColumn("step", F.expr(f"CAST((key * 20) DIV {n} AS INT)"))
    first = f.groupBy("fp").agg(F.min("step").alias("step")).groupBy("step").agg(F.count("*").alias("n"))
    return first.select("step", F.sum("n").over(Window.orderBy("step")).alias("stored"))


@query("w2_hits", f"SELECT count(*)::BIGINT AS probes, count(*)::BIGINT AS hits FROM ({ORD})")
def w2_hits(s, d):
    f = PackedFilter.build(orders(s, d), "key", unary_spec(s, d))
    return f.may_contain(orders(s, d), "key").agg(F.count("*").alias("probes"), F.sum(F.col("found").cast(BIG)).alias("hits"))


@query("w3_misses", f"SELECT count(*)::BIGINT AS probes, count(*) FILTER (WHERE {FP('key', 23)} IN (SELECT fp FROM {counts(ORD, 23)}))::BIGINT AS hits FROM ({ABSENT})")
def w3_misses(s, d):
    f = PackedFilter.build(orders(s, d), "key", ord_spec(s, d))
    return f.may_contain(absent(s, d), "key").agg(F.count("*").alias("probes"), F.sum(F.col("found").cast(BIG)).alias("hits"))


@query("w3_fpr_sweep", " UNION ALL ".join(f"SELECT {p}::INT AS p, count(*) FILTER (WHERE {FP('key', p)} IN (SELECT fp FROM {counts(ORD, p)}))::BIGINT AS hits FROM ({ABSENT})" for p in (14, 16, 18, 20, 22)))
def w3_fpr_sweep(s, d):
    # all widths in one pass: one row a key and width
    ps = (14, 16, 18, 20, 22)
    wide = lambda df: df.select(F.explode(F.array(*(F.struct(F.lit(p).alias("p"), F.shiftright("h", 60 - p).alias("fp")) for p in ps))).alias("x")).select("x.*")
    h = TallyFilter(None, FilterSpec(60, 1, 0, "md5_60"))
    stored = wide(h.probe(orders(s, d), "key").withColumnRenamed("fp", "h")).distinct().withColumn("on", F.lit(1))
    return wide(h.probe(absent(s, d), "key").withColumnRenamed("fp", "h")).join(stored, ["p", "fp"], "left").groupBy("p").agg(F.count("on").alias("hits"))


@query("w4_zipf_counts", f"SELECT cnt AS copies, count(*)::BIGINT AS fps FROM {counts(WORDS, 26)} GROUP BY 1")
def w4_zipf_counts(s, d):
    return TallyFilter.build(doc_words(s, d), "key", word_spec(s, d)).logical.groupBy(F.col("cnt").alias("copies")).agg(F.count("*").alias("fps"))


@query("w4_zipf_space", f"WITH {layout_ctes(counts(WORDS, 26), S_WORD)} SELECT count(*)::BIGINT AS stored, sum(cnt)::BIGINT AS items, sum(w)::BIGINT AS slots, round(sum(w) * 11.125 / count(*), 6)::DOUBLE AS bits_per_distinct FROM s")
def w4_zipf_space(s, d):
    from tally.operators.layout import with_widths

    f = TallyFilter.build(doc_words(s, d), "key", word_spec(s, d))
    w = with_widths(f.logical, f.spec)
    return w.agg(F.count("*").alias("stored"), F.sum("cnt").alias("items"), F.sum("w").alias("slots"), F.round(F.sum("w") * F.lit(f.spec.r + 2.125) / F.count("*"), 6).alias("bits_per_distinct"))


@query("w4_zipf_absent", f"SELECT count(*) FILTER (WHERE {FP('key', 26)} IN (SELECT fp FROM {counts(WORDS, 26)}))::BIGINT AS hits FROM ({ABSENT})")
def w4_zipf_absent(s, d):
    return TallyFilter.build(doc_words(s, d), "key", word_spec(s, d)).members(absent(s, d), "key").agg(F.count("*").alias("hits"))


@query("w5_cuckoo_break", f"WITH c AS (SELECT ({H('key')} >> 57)::INT AS shard, count(*) AS n FROM ({WORDS}) GROUP BY key, 1) SELECT shard, max(n) > 8 AS broken FROM c GROUP BY shard")
def w5_cuckoo_break(s, d):
    """A cuckoo filter filled with all words until an insert fails: certain where a word has more copies than two buckets have lanes.

    Words come in order, so what stands behind a shard's first such word is never inserted and stays where it is."""
    w = until_certain(doc_words(s, d), "key")
    c = build_cuckoo(w, "key", buckets=1 << 14, stop=True)
    return c.groupBy("shard").agg((F.sum((F.col("kind") == "failed").cast("int")) > 0).alias("broken"))


@query("w6_blocks_touched", f"WITH {layout_ctes(counts(ORD, 23), S_ORD)} SELECT sum(run_end // 64 - quot // 64 + 1)::BIGINT AS blocks, count(*)::BIGINT AS runs FROM runs")
def w6_blocks_touched(s, d):
    r = TallyFilter.build(orders(s, d), "key", ord_spec(s, d)).runs()
    return r.agg(F.sum(F.expr("run_end div 64 - quot div 64 + 1")).alias("blocks"), F.count("*").alias("runs"))


@query("w7_merge_equals_whole", "SELECT k::INT AS k, 0::BIGINT AS differing FROM (SELECT unnest([2, 4, 8]) AS k)")
def w7_merge_equals_whole(s, d):
    p, sp = parts(s, d), part_spec(s, d)
    whole = TallyFilter.build(p, "key", sp).logical
    out = None
    for k in (2, 4, 8):
        fs = [TallyFilter.build(p.filter(F.col("l_orderkey") % k == i), "key", sp) for i in range(k)]
        m = fs[0].merge(*fs[1:]).logical.withColumnRenamed("cnt", "c")
        diff = whole.join(m, "fp", "full_outer").filter("NOT (cnt <=> c)").agg(F.count("*").alias("differing")).select(F.lit(k).alias("k"), "differing")
        out = diff if out is None else out.union(diff)
    return out


GRAMS = "SELECT doc_id, substr(text, i::BIGINT, 28) AS key FROM (SELECT doc_id, text FROM documents WHERE length(text) >= 28), LATERAL (SELECT unnest(generate_series(1::BIGINT, length(text) - 27)) AS i)"


def grams(s, d):
    return kgrams.char_grams(t(s, d, "documents"), "text", 28).withColumnRenamed("gram", "key")


def gram_counts(s, d):
    return TallyFilter.build(grams(s, d), "key", S_GRAM).logical


def wide_gram_counts(s, d):
    """Counts of grams that travel as stretches of text: a gram a row would be several times the text."""
    return gram_filter(t(s, d, "documents"), "text", 28, S_STRETCH).logical


def each(src: str) -> str:
    return f"(SELECT key, count(*)::BIGINT AS cnt FROM ({src}) GROUP BY key)"


@query("w8_kgram_counts", f"SELECT sum(cnt)::BIGINT AS total, count(*)::BIGINT AS stored, max(cnt)::BIGINT AS most FROM {each(GRAMS)}")
def w8_kgram_counts(s, d):
    return wide_gram_counts(s, d).agg(F.sum("cnt").alias("total"), F.count("*").alias("stored"), F.max("cnt").alias("most"))


@query("w8_kgram_singletons", f"SELECT count(*)::BIGINT AS singletons FROM {each(GRAMS)} WHERE cnt = 1")
def w8_kgram_singletons(s, d):
    return wide_gram_counts(s, d).filter("cnt = 1").agg(F.count("*").alias("singletons"))


@query("w8_kgram_repeats", f"SELECT fp, cnt FROM {counts(GRAMS, 36)} WHERE cnt >= 100")
def w8_kgram_repeats(s, d):
    return gram_counts(s, d).filter("cnt >= 100")


_ACGT = GRAMS.replace("SELECT doc_id, text FROM documents WHERE length(text) >= 28", "SELECT doc_id, x AS text FROM (SELECT doc_id, regexp_replace(lower(text), '[^acgt]', '', 'g') AS x FROM documents) WHERE length(x) >= 28")


@query("w8_acgt_kgrams", f"SELECT sum(cnt)::BIGINT AS total, count(*)::BIGINT AS stored, count(*) FILTER (WHERE cnt = 1)::BIGINT AS singletons FROM {each(_ACGT)}")
def w8_acgt_kgrams(s, d):
    docs = t(s, d, "documents").select("doc_id", F.regexp_replace(F.lower("text"), "[^acgt]", "").alias("text"))
    c = TallyFilter.build(kgrams.char_grams(docs, "text", 28), "gram", S_WIDE).logical
    return c.agg(F.sum("cnt").alias("total"), F.count("*").alias("stored"), F.sum((F.col("cnt") == 1).cast(BIG)).alias("singletons"))


_W5 = "SELECT array_to_string(w[i:i+4], ' ') AS key FROM (SELECT regexp_extract_all(lower(text), '[a-z]+') AS w FROM documents), LATERAL (SELECT unnest(generate_series(1::BIGINT, len(w) - 4)) AS i)"


@query("w8_word_grams", f"SELECT sum(cnt)::BIGINT AS total, count(*)::BIGINT AS stored, max(cnt)::BIGINT AS most FROM {each(_W5)}")
def w8_word_grams(s, d):
    c = TallyFilter.build(kgrams.word_grams(t(s, d, "documents"), "text", 5), "gram", S_WIDE).logical
    return c.agg(F.sum("cnt").alias("total"), F.count("*").alias("stored"), F.max("cnt").alias("most"))


def _mon(th: int) -> str:
    return f"SELECT user_id AS id, sum((event_type = 'error')::INT)::BIGINT AS flagged, sum((event_type = 'error')::INT) > {th} AS anomalous FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS rn FROM events) WHERE rn <= 25 GROUP BY user_id HAVING count(*) = 25"


def packets(s, d):
    return monitor.packets(t(s, d, "events"))


@query("w9_monitor_exact", _mon(20))
def w9_monitor_exact(s, d):
    return monitor.exact_batch(packets(s, d))


@query("w9_monitor_low_threshold", _mon(8))
def w9_monitor_low_threshold(s, d):
    return monitor.exact_batch(packets(s, d), threshold=8)


_MONF = f"SELECT id, n.cnt AS n, coalesce(b.cnt, 0)::BIGINT AS flagged, coalesce(b.cnt, 0) * 25 > n.cnt * 8 AS anomalous FROM (SELECT DISTINCT user_id AS id FROM events) JOIN {counts('SELECT user_id AS key FROM events', 30)} n ON n.fp = {FP('id', 30)} LEFT JOIN {counts('SELECT user_id AS key, event_type FROM events', 30, chr(101) + 'vent_type = ' + chr(39) + 'error' + chr(39))} b ON b.fp = n.fp WHERE n.cnt >= 25"


@query("w9_monitor_filter", _MONF)
def w9_monitor_filter(s, d):
    return monitor.with_filters(packets(s, d), FilterSpec(30, 12, 2, "md5_60"), threshold=8)


@query("monitor_quality", f"WITH g AS ({_MONF}), e AS ({_mon(8)}) SELECT count(*) FILTER (WHERE g.anomalous AND e.anomalous)::BIGINT AS detected, count(*) FILTER (WHERE e.anomalous AND NOT coalesce(g.anomalous, FALSE))::BIGINT AS missed, count(*) FILTER (WHERE g.anomalous AND NOT coalesce(e.anomalous, FALSE))::BIGINT AS wrong FROM e FULL JOIN g USING (id)")
def monitor_quality(s, d):
    return monitor.quality(w9_monitor_filter(s, d), w9_monitor_low_threshold(s, d))


def _u(seed: int) -> str:
    return f"(('0x' || substr(md5(event_id || ':{seed}'), 1, 15))::BIGINT / {float(1 << 60)!r}::DOUBLE)"


_PL_KEYS, _AS_KEYS = 1_000, 128
_PL_TOP = 1 - float(_PL_KEYS) ** (1 - 1.3)
POWER = f"SELECT event_id, floor(pow(1 - {_u(1)} * {_PL_TOP!r}::DOUBLE, {1 / (1 - 1.3)!r}::DOUBLE))::BIGINT AS key FROM events"
ACTIVE = f"SELECT event_id, n, floor(event_id / n::DOUBLE * {4.0 * _AS_KEYS!r}::DOUBLE + ({_u(1)} + {_u(2)} + {_u(3)}) / 3 * {_AS_KEYS})::BIGINT AS key FROM events, (SELECT max(event_id) + 1 AS n FROM events)"


def power_law(s, d):
    e = t(s, d, "events")
    return e.select("event_id", generators.power_law_key(F.col("event_id"), _PL_KEYS).alias("key"))


def active_set(s, d):
    e = t(s, d, "events")
    n = e.agg(F.max("event_id") + 1).first()[0]
    return e.select("event_id", F.lit(n).alias("n"), generators.active_set_key(F.col("event_id"), n, _AS_KEYS).alias("key"))


@query("w10_power_law_counts", f"SELECT key, count(*)::BIGINT AS est FROM ({POWER}) GROUP BY key")
def w10_power_law_counts(s, d):
    """Packets of a static set of keys by a power law, counted in a packed filter wide enough to be exact."""
    p = power_law(s, d)
    return PackedFilter.build(p, "key", FilterSpec(40, 12, 2, "md5_60")).count(p.select("key").distinct(), "key").select("key", "est")


@query("w11_active_set_counts", f"SELECT key, count(*)::BIGINT AS est FROM ({ACTIVE}) GROUP BY key")
def w11_active_set_counts(s, d):
    """Packets of an active set that moves on, counted the same way."""
    p = active_set(s, d)
    return PackedFilter.build(p, "key", FilterSpec(40, 14, 2, "md5_60")).count(p.select("key").distinct(), "key").select("key", "est")


@query("w12_first_packets", f"SELECT f.step::INT AS step, source, count(*)::BIGINT AS packets, count(DISTINCT key)::BIGINT AS stored FROM range(1, 11) AS f(step), (SELECT 'active' AS source, event_id, key, n FROM ({ACTIVE}) UNION ALL SELECT 'power', event_id, key, (SELECT max(event_id) + 1 FROM events) FROM ({POWER})) WHERE event_id * 10 < n * f.step GROUP BY ALL")
def w12_first_packets(s, d):
    """What the first tenth, two tenths, ... of both streams store, in one pass: a key counts from its first step on."""
    a = active_set(s, d)
    p = power_law(s, d).join(F.broadcast(a.select("n").limit(1)))
    both = a.withColumn("source", F.lit("active")).unionByName(p.withColumn("source", F.lit("power")))
    both = both.withColumn("step", F.expr("CAST(event_id * 10 DIV n + 1 AS INT)"))
    first = both.groupBy("source", "key").agg(F.min("step").alias("step")).groupBy("source", "step").agg(F.count("*").alias("stored"))
    every = both.groupBy("source", "step").agg(F.count("*").alias("packets"))
    w = Window.partitionBy("source").orderBy("step")
    out = every.join(first, ["source", "step"], "left").select("step", "source", F.sum("packets").over(w).alias("packets"), F.sum(F.coalesce("stored", F.lit(0))).over(w).alias("stored"))
    return out


@query("w11_activity_by_day", "SELECT date_trunc('day', ts)::DATE::VARCHAR AS day, count(*)::BIGINT AS packets, count(DISTINCT user_id)::BIGINT AS ids FROM events GROUP BY 1")
def w11_activity_by_day(s, d):
    e = t(s, d, "events")
    return e.groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("packets"), F.countDistinct("user_id").alias("ids"))


_STEPS = (20, 50, 80, 95)
_CL = "w AS (SELECT *, CASE WHEN start = lag(run_end) OVER (PARTITION BY shard ORDER BY quot) + 1 THEN 0 ELSE 1 END AS n FROM runs), k AS (SELECT *, sum(n) OVER (PARTITION BY shard ORDER BY quot) AS c FROM w)"


@query("w14_scan_cost_by_load", " UNION ALL ".join(f"SELECT {x}::INT AS load_pct, classic, rank_select FROM (WITH {layout_ctes(counts(ORD, 23, f'key % 100 < {x}'), S_UNARY)}, {_CL} SELECT sum(run_end - first + 1)::BIGINT AS classic, sum(width)::BIGINT AS rank_select FROM (SELECT *, min(start) OVER (PARTITION BY shard, c) AS first FROM k))" for x in _STEPS))
def w14_scan_cost_by_load(s, d):
    # all loads in one pass: the step takes the shard's place in windows
    f = RankSelectFilter.build(orders(s, d), "key", unary_spec(s, d))
    fps = f.probe(orders(s, d), "key").select("fp", (F.col("key") % 100).alias("m"))
    each = fps.select("fp", F.explode(F.filter(F.array(*map(F.lit, _STEPS)), lambda x: F.col("m") < x)).alias("load_pct"))
    runs = split(each.groupBy("fp", "load_pct").agg(F.count("*").alias("w")), f.spec)
    runs = runs.groupBy((F.col("load_pct") * 1000 + F.col("shard")).alias("shard"), "quot").agg(F.sum("w").alias("width"))
    c = scan_costs(place(runs))
    return c.groupBy(F.expr("shard div 1000").cast("int").alias("load_pct")).agg(F.sum("classic_slots").alias("classic"), F.sum("rank_select_slots").alias("rank_select"))


@query("w15_prefilter_semi", "SELECT o_orderkey AS key FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
def w15_prefilter_semi(s, d):
    return prefilter_join(orders(s, d), lorders(s, d), "key", FilterSpec(36, 16, 4, "md5_60"), "left_semi")


@query("w15_prefilter_anti", f"SELECT key FROM ({ORD}) WHERE {FP('key', 23)} NOT IN (SELECT fp FROM {counts(LORD, 23)})")
def w15_prefilter_anti(s, d):
    keys = lorders(s, d)
    return TallyFilter.build(keys, "key", sized(S_ORD, keys)).non_members(orders(s, d), "key").select("key")


@query("w15_doc_dedup", "SELECT count(*)::BIGINT AS n_docs, count(DISTINCT text)::BIGINT AS n_distinct, (SELECT count(DISTINCT url) FROM pages)::BIGINT AS urls FROM documents")
def w15_doc_dedup(s, d):
    docs, pages = t(s, d, "documents"), t(s, d, "pages")
    wide = FilterSpec(60, 16, 4, "md5_60")
    one = TallyFilter.build(docs, "text", wide).logical.agg(F.sum("cnt").alias("n_docs"), F.count("*").alias("n_distinct"))
    return one.join(TallyFilter.build(pages, "url", wide).logical.agg(F.count("*").alias("urls")))


@query("w16_rare_gram_docs", f"WITH g AS ({GRAMS}), c AS {counts(GRAMS, 36)} SELECT doc_id, quality, count(*)::BIGINT AS n_grams, count(*) FILTER (WHERE cnt = 1)::BIGINT AS rare FROM g JOIN c ON c.fp = {FP('key', 36)} JOIN labels USING (doc_id) GROUP BY doc_id, quality")
def w16_rare_gram_docs(s, d):
    """A fingerprint with a count of 1 has one gram in one document, so counting can keep whose it is: no gram is asked back."""
    docs = t(s, d, "documents")
    f = TallyFilter(None, S_GRAM).probe(grams(s, d), "key").groupBy("fp").agg(F.count("*").alias("cnt"), F.min("doc_id").alias("doc_id"))
    rare = f.filter("cnt = 1").groupBy("doc_id").agg(F.count("*").alias("rare"))
    n = docs.filter(F.length("text") >= 28).groupBy("doc_id").agg(F.sum(F.length("text") - 27).alias("n_grams"))
    each = t(s, d, "labels").join(n, "doc_id").join(rare, "doc_id", "left")
    return each.groupBy("doc_id", "quality").agg(F.sum("n_grams").alias("n_grams"), F.sum(F.coalesce("rare", F.lit(0).cast(BIG))).alias("rare"))


_W8 = "SELECT doc_id, array_to_string(w[i:i+7], ' ') AS key FROM (SELECT {id} AS doc_id, regexp_extract_all(lower(text), '[a-z]+') AS w FROM {t}), LATERAL (SELECT unnest(generate_series(1::BIGINT, len(w) - 7)) AS i)"


@query("w17_benchmark_overlap", f"SELECT doc_id, count(*)::BIGINT AS n_grams, count(*) FILTER (WHERE {FP('key', 36)} IN (SELECT fp FROM {counts(_W8.format(id='item_id', t='benchmark'), 36)}))::BIGINT AS hits FROM ({_W8.format(id='doc_id', t='documents')}) GROUP BY doc_id")
def w17_benchmark_overlap(s, d):
    items = kgrams.word_grams(t(s, d, "benchmark"), "text", 8, ["item_id"])
    f = TallyFilter.build(items, "gram", S_GRAM)
    return f.may_contain(kgrams.word_grams(t(s, d, "documents"), "text", 8), "gram").groupBy("doc_id").agg(F.count("*").alias("n_grams"), F.sum(F.col("found").cast(BIG)).alias("hits"))


@query("w18_role_words", "SELECT role, word, count(*)::BIGINT AS cnt FROM (SELECT role, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM conversations) GROUP BY role, word")
def w18_role_words(s, d):
    w = kgrams.words(t(s, d, "conversations"), "text", ["role"]).distinct()
    f = TallyFilter.build(kgrams.words(t(s, d, "conversations"), "text", ["role"]), ["role", "word"], FilterSpec(60, 18, 4, "md5_60"))
    return f.count(w, ["role", "word"]).select("role", "word", F.col("est").alias("cnt"))


@query("w18_url_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, count(*)::BIGINT AS cnt FROM pages GROUP BY 1")
def w18_url_hosts(s, d):
    h = t(s, d, "pages").select(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host"))
    return TallyFilter.build(h, "host", FilterSpec(60, 12, 2, "md5_60")).count(h.distinct(), "host").select("host", F.col("est").alias("cnt"))


@query("w18_label_counts", "SELECT label, count(*)::BIGINT AS cnt FROM embeddings GROUP BY 1")
def w18_label_counts(s, d):
    h = t(s, d, "embeddings").select("label")
    return TallyFilter.build(h, "label", FilterSpec(40, 8, 2, "md5_60")).count(h.distinct(), "label").select("label", F.col("est").alias("cnt"))


@query("w19_star_counts", "SELECT 'segment' AS dim, c_mktsegment AS key, count(*)::BIGINT AS cnt FROM customer GROUP BY 2 UNION ALL SELECT 'brand', p_brand, count(*)::BIGINT FROM part GROUP BY 2 UNION ALL SELECT 'supplier_nation', s_nationkey::VARCHAR, count(*)::BIGINT FROM supplier GROUP BY 2 UNION ALL SELECT 'region', r_name, count(*)::BIGINT FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY 2")
def w19_star_counts(s, d):
    nr = t(s, d, "nation").join(F.broadcast(t(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    src = (("segment", t(s, d, "customer"), "c_mktsegment"), ("brand", t(s, d, "part"), "p_brand"), ("supplier_nation", t(s, d, "supplier"), "s_nationkey"), ("region", nr, "r_name"))
    out = None
    for dim, df, c in src:
        k = df.select(F.lit(dim).alias("dim"), F.col(c).cast("string").alias("key"))
        out = k if out is None else out.union(k)
    f = TallyFilter.build(out, ["dim", "key"], FilterSpec(60, 10, 2, "md5_60"))
    return f.count(out.distinct(), ["dim", "key"]).select("dim", "key", F.col("est").alias("cnt"))
