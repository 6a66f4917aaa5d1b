"""The relational, scalar, window and streaming-twin operators around the filters."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from tally.functions.hashing import hash60
from tally.queries.registry import query, t

BIG = "bigint"


def n_rows(df):
    return df.agg(F.count("*").alias("n"))


@query("op_scan_pruned", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_orderkey BETWEEN 100 AND 200")
def op_scan_pruned(s, d):
    return t(s, d, "lineitem").filter("l_orderkey BETWEEN 100 AND 200").select("l_orderkey", "l_quantity")


@query("op_project", "SELECT o_orderkey, (o_orderkey * 2 + 1)::BIGINT AS odd, o_orderkey::VARCHAR AS k FROM orders")
def op_project(s, d):
    return t(s, d, "orders").select("o_orderkey", (F.col("o_orderkey") * 2 + 1).alias("odd"), F.col("o_orderkey").cast("string").alias("k"))


@query("op_filter", "SELECT o_orderkey FROM orders WHERE o_orderkey < 500 AND o_orderpriority LIKE '%H%' OR o_orderstatus IN ('F') AND o_custkey IS NOT DISTINCT FROM 7")
def op_filter(s, d):
    return t(s, d, "orders").filter((F.col("o_orderkey") < 500) & F.col("o_orderpriority").like("%H%") | F.col("o_orderstatus").isin("F") & F.col("o_custkey").eqNullSafe(7)).select("o_orderkey")


@query("op_join_broadcast", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def op_join_broadcast(s, d):
    return t(s, d, "nation").join(F.broadcast(t(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")


_J = "SELECT count(*)::BIGINT AS n, sum(l_linenumber)::BIGINT AS total FROM orders JOIN lineitem ON o_orderkey = l_orderkey"


@query("op_join_sortmerge", _J)
def op_join_sortmerge(s, d):
    return t(s, d, "orders").hint("merge").join(t(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("total"))


@query("op_join_shuffle_hash", _J)
def op_join_shuffle_hash(s, d):
    return t(s, d, "orders").hint("shuffle_hash").join(t(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("total"))


for _how, _w in (("semi", "IN"), ("anti", "NOT IN")):

    @query(f"op_join_{_how}", f"SELECT o_orderkey FROM orders WHERE o_orderkey {_w} (SELECT l_orderkey FROM lineitem)")
    def _sa(s, d, how=_how):
        return t(s, d, "orders").join(t(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), f"left_{how}").select("o_orderkey")


@query("op_join_full", "SELECT count(*)::BIGINT AS n, count(a.k)::BIGINT AS l, count(b.k)::BIGINT AS r FROM (SELECT o_orderkey AS k FROM orders WHERE o_orderkey % 2 = 0) a FULL JOIN (SELECT o_orderkey AS k FROM orders WHERE o_orderkey % 3 = 0) b ON a.k = b.k")
def op_join_full(s, d):
    o = t(s, d, "orders").select("o_orderkey")
    a, b = (o.filter(F.col("o_orderkey") % m == 0).select(F.col("o_orderkey").alias(x)) for m, x in ((2, "a"), (3, "b")))
    return a.join(b, F.col("a") == F.col("b"), "full_outer").agg(F.count("*").alias("n"), F.count("a").alias("l"), F.count("b").alias("r"))


@query("op_join_range", "SELECT b, count(*)::BIGINT AS n FROM orders JOIN range(0, 10) AS g(b) ON o_totalprice >= b * 50000 AND o_totalprice < (b + 1) * 50000 GROUP BY b")
def op_join_range(s, d):
    # ranges of known width become an equi-join on the bucket
    g = s.range(10).select(F.col("id").alias("b"))
    o = t(s, d, "orders").withColumn("bucket", F.floor(F.col("o_totalprice") / 50_000))
    return o.join(F.broadcast(g), (F.col("bucket") == F.col("b")) & (F.col("o_totalprice") >= F.col("b") * 50_000)).groupBy("b").agg(F.count("*").alias("n"))


@query("op_join_asof", "SELECT e.event_id, c.event_id AS click FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type <> 'error') c ON e.user_id = c.user_id AND e.ts >= c.ts")
def op_join_asof(s, d):
    # one sort by user and time; the last earlier event of the other kind is carried along
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    e = t(s, d, "events").withColumn("click", F.last(F.when(F.col("event_type") != "error", F.col("event_id")), ignorenulls=True).over(w))
    return e.filter("event_type = 'error'").select("event_id", "click")


@query("op_join_interval", "SELECT count(*)::BIGINT AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def op_join_interval(s, d):
    e = t(s, d, "events").select("user_id", "ts")
    a, b = e.select("user_id", F.col("ts").alias("a")), e.select("user_id", F.col("ts").alias("b"))
    return n_rows(a.join(b, "user_id").filter((F.col("b") > F.col("a")) & (F.col("b") <= F.col("a") + F.expr("INTERVAL 1 HOUR"))))


@query("op_join_cross", "SELECT n_name, b::INT AS bits FROM nation, range(1, 6) AS g(b)")
def op_join_cross(s, d):
    # a parameter grid: both sides of fixed size
    return t(s, d, "nation").select("n_name").crossJoin(s.range(1, 6).select(F.col("id").cast("int").alias("bits")))


@query("op_join_lateral", "SELECT o_orderkey, x.i::INT AS i FROM orders, LATERAL (SELECT unnest(range((o_orderkey % 3)::BIGINT)) AS i) x")
def op_join_lateral(s, d):
    return t(s, d, "orders").select("o_orderkey", F.explode(F.when(F.col("o_orderkey") % 3 > 0, F.sequence(F.lit(0), (F.col("o_orderkey") % 3 - 1).cast("int")))).alias("i"))


@query("op_agg_hash", "SELECT l_returnflag, count(*)::BIGINT AS n, sum(l_linenumber)::BIGINT AS lines, max(l_orderkey)::BIGINT AS top FROM lineitem GROUP BY 1")
def op_agg_hash(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("lines"), F.max("l_orderkey").alias("top"))


@query("op_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey)::BIGINT AS parts FROM lineitem GROUP BY 1")
def op_agg_distinct(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"))


@query("op_agg_filter", "SELECT count(*) FILTER (WHERE event_type = 'error')::BIGINT AS errors, count(*)::BIGINT AS n FROM events")
def op_agg_filter(s, d):
    return t(s, d, "events").agg(F.count(F.when(F.col("event_type") == "error", 1)).alias("errors"), F.count("*").alias("n"))


_G = "SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n FROM lineitem GROUP BY "


@query("op_agg_rollup", _G + "ROLLUP (l_returnflag, l_linestatus)")
def op_agg_rollup(s, d):
    return t(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("op_agg_cube", _G + "CUBE (l_returnflag, l_linestatus)")
def op_agg_cube(s, d):
    return t(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("op_agg_grouping_sets", _G + "GROUPING SETS ((l_returnflag), (l_linestatus))")
def op_agg_grouping_sets(s, d):
    return t(s, d, "lineitem").groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")]], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("op_agg_bits", "SELECT l_returnflag, bit_or(l_linenumber)::BIGINT AS o, bit_and(l_linenumber)::BIGINT AS a, bit_xor(l_linenumber)::BIGINT AS x FROM lineitem GROUP BY 1")
def op_agg_bits(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag").agg(F.bit_or("l_linenumber").cast(BIG).alias("o"), F.bit_and("l_linenumber").cast(BIG).alias("a"), F.bit_xor("l_linenumber").cast(BIG).alias("x"))


@query("op_agg_percentile", "SELECT quantile_cont(n, 0.5)::DOUBLE AS median, quantile_cont(n, 0.9)::DOUBLE AS p90 FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_orderkey)")
def op_agg_percentile(s, d):
    return t(s, d, "lineitem").groupBy("l_orderkey").count().agg(F.percentile("count", 0.5).alias("median"), F.percentile("count", 0.9).alias("p90"))


@query("op_pivot", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F')::BIGINT AS F, count(*) FILTER (WHERE l_linestatus = 'O')::BIGINT AS O FROM lineitem GROUP BY 1")
def op_pivot(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


_WE = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"


def by_user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


@query("op_win_rank", "SELECT c_custkey, rank() OVER w::INT AS r, dense_rank() OVER w::INT AS dr, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment, c_custkey)::INT AS rn FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)".replace("OVER w::INT", "OVER w"))
def op_win_rank(s, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    return t(s, d, "customer").select("c_custkey", F.rank().over(w).cast(BIG).alias("r"), F.dense_rank().over(w).cast(BIG).alias("dr"), F.row_number().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment", "c_custkey")).alias("rn"))


@query("op_win_ntile", "SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS q FROM customer")
def op_win_ntile(s, d):
    return t(s, d, "customer").select("c_custkey", F.ntile(4).over(Window.partitionBy("c_nationkey").orderBy("c_custkey")).cast(BIG).alias("q"))


@query("op_win_lag", f"SELECT event_id, lag(event_id) {_WE} AS prev, lead(event_id) {_WE} AS next FROM events")
def op_win_lag(s, d):
    return t(s, d, "events").select("event_id", F.lag("event_id").over(by_user()).alias("prev"), F.lead("event_id").over(by_user()).alias("next"))


@query("op_win_last_value", f"SELECT event_id, last_value(CASE WHEN event_type = 'error' THEN event_id END IGNORE NULLS) {_WE} AS last_error FROM events")
def op_win_last_value(s, d):
    return t(s, d, "events").select("event_id", F.last(F.when(F.col("event_type") == "error", F.col("event_id")), ignorenulls=True).over(by_user()).alias("last_error"))


@query("op_win_running", "SELECT event_id, (sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING))::BIGINT AS total FROM events")
def op_win_running(s, d):
    return t(s, d, "events").select("event_id", F.sum("event_id").over(by_user().rowsBetween(Window.unboundedPreceding, 0)).alias("total"))


@query("op_win_range", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 500 PRECEDING AND CURRENT ROW)::BIGINT AS n FROM orders")
def op_win_range(s, d):
    return t(s, d, "orders").select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rangeBetween(-500, 0)).alias("n"))


@query("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def op_topk(s, d):
    return t(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@query("op_topk_per_group", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3")
def op_topk_per_group(s, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t(s, d, "orders").withColumn("rn", F.row_number().over(w)).filter("rn <= 3").select("o_custkey", "o_orderkey")


def _halves(s, d):
    li = t(s, d, "lineitem")
    return li.filter("l_linenumber <= 3").select("l_partkey"), li.filter("l_linenumber >= 3").select("l_partkey")


_SETS = {"union": ("UNION", lambda a, b: a.union(b).distinct()), "union_all": ("UNION ALL", lambda a, b: a.union(b)), "intersect": ("INTERSECT", lambda a, b: a.intersect(b)), "intersect_all": ("INTERSECT ALL", lambda a, b: a.intersectAll(b)), "except": ("EXCEPT", lambda a, b: a.subtract(b)), "except_all": ("EXCEPT ALL", lambda a, b: a.exceptAll(b))}
for _k, (_sql, _f) in _SETS.items():

    @query(f"op_{_k}", f"SELECT l_partkey FROM lineitem WHERE l_linenumber <= 3 {_sql} SELECT l_partkey FROM lineitem WHERE l_linenumber >= 3")
    def _set(s, d, f=_f):
        return f(*_halves(s, d))


@query("op_string", "SELECT c_custkey, lower(c_name) AS l, substr(c_name, 1, 4) AS p, c_name || '|' || c_mktsegment AS j, lpad(c_custkey::VARCHAR, 8, '0') AS z, md5(c_name) AS h FROM customer")
def op_string(s, d):
    return t(s, d, "customer").select("c_custkey", F.lower("c_name").alias("l"), F.substring("c_name", 1, 4).alias("p"), F.concat_ws("|", "c_name", "c_mktsegment").alias("j"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("z"), F.md5("c_name").alias("h"))


@query("op_date", "SELECT event_id, epoch_us(ts) AS us, year(ts)::INT AS y, dayofweek(ts)::INT + 1 AS dow, strftime(date_trunc('hour', ts), '%Y-%m-%d %H') AS hour FROM events")
def op_date(s, d):
    return t(s, d, "events").select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.year("ts").alias("y"), F.dayofweek("ts").cast(BIG).alias("dow"), F.date_format("ts", "yyyy-MM-dd HH").alias("hour"))


@query("op_math", "SELECT o_orderkey, round(log2(o_orderkey + 1), 6)::DOUBLE AS l2, ceil(ln(o_orderkey + 1))::BIGINT AS c, floor(sqrt(o_orderkey))::BIGINT AS f, (o_orderkey % 7)::BIGINT AS m, (o_orderkey // 7)::BIGINT AS q FROM orders")
def op_math(s, d):
    k = F.col("o_orderkey")
    return t(s, d, "orders").select(k, F.round(F.log2(k + 1), 6).alias("l2"), F.ceil(F.log(k + 1)).alias("c"), F.floor(F.sqrt(k)).alias("f"), F.pmod(k, F.lit(7)).cast(BIG).alias("m"), F.expr("o_orderkey div 7").alias("q"))


@query("op_array", "SELECT o_orderkey, list_sum(list_transform(range(o_orderkey % 10 + 1), lambda x: x * x))::BIGINT AS squares, array_to_string(list_filter(range(o_orderkey % 10 + 1), lambda x: x % 2 = 1), ',') AS odd FROM orders")
def op_array(s, d):
    seq = F.sequence(F.lit(0), F.col("o_orderkey") % 10)
    return t(s, d, "orders").select("o_orderkey", F.aggregate(seq, F.lit(0).cast(BIG), lambda a, x: a + x * x).alias("squares"), F.array_join(F.filter(seq, lambda x: x % 2 == 1).cast("array<string>"), ",").alias("odd"))


@query("op_map", "SELECT role, count(*)::BIGINT AS n FROM conversations GROUP BY role")
def op_map(s, d):
    m = t(s, d, "conversations").groupBy("role").count().agg(F.map_from_entries(F.collect_list(F.struct("role", "count"))).alias("m"))
    return m.select(F.explode("m").alias("role", "n"))


@query("op_json", "SELECT (props->>'$.k')::BIGINT AS k, count(*)::BIGINT AS n FROM events GROUP BY 1")
def op_json(s, d):
    return t(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast(BIG).alias("k")).agg(F.count("*").alias("n"))


@query("op_bits", "SELECT o_orderkey, (o_orderkey << 3)::BIGINT AS l, (o_orderkey >> 2)::BIGINT AS r, (o_orderkey & 255)::BIGINT AS a, (o_orderkey | 4096)::BIGINT AS o, xor(o_orderkey, 4095)::BIGINT AS x, bit_count(o_orderkey)::INT AS c FROM orders")
def op_bits(s, d):
    k = F.col("o_orderkey")
    return t(s, d, "orders").select(k, F.shiftleft(k, 3).alias("l"), F.shiftright(k, 2).alias("r"), k.bitwiseAND(255).alias("a"), k.bitwiseOR(4096).alias("o"), k.bitwiseXOR(4095).alias("x"), F.bit_count(k).alias("c"))


@query("op_sql_functions", "SELECT o_orderkey, ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 15))::BIGINT >> 9 AS quot, ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 15))::BIGINT & 511 AS rem FROM orders")
def op_sql_functions(s, d):
    from tally.functions.bits import register

    register(s)
    return t(s, d, "orders").withColumn("h", hash60("o_orderkey")).selectExpr("o_orderkey", "tally_quotient(h, 9) AS quot", "tally_remainder(h, 9) AS rem")


@query("op_tumbling", "SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS w, user_id, count(*)::BIGINT AS n FROM events GROUP BY 1, 2")
def op_tumbling(s, d):
    from tally.streaming.monitor import packets, tumbling

    return tumbling(packets(t(s, d, "events")), "1 hour").select(F.unix_micros("window_start").alias("w"), F.col("id").alias("user_id"), "n")


@query("op_sliding", "SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR * i)::BIGINT AS w, count(*)::BIGINT AS n FROM events, range(0, 2) AS g(i) GROUP BY 1")
def op_sliding(s, d):
    e = t(s, d, "events").select(F.col("ts").cast("timestamp").alias("ts"))
    return e.groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("w"), "n")


@query("op_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, k::BIGINT AS session, count(*)::BIGINT AS n FROM s GROUP BY 1, 2")
def op_session(s, d):
    e = t(s, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    g = e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return g.select("user_id", F.row_number().over(Window.partitionBy("user_id").orderBy("w.start")).cast(BIG).alias("session"), "n")
