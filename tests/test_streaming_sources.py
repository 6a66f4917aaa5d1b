"""Streams equal their batch twins; generators and formats give what they say."""

from pyspark.sql import functions as F

from tally.operators.filters import TallyFilter
from tally.plans.spec import FilterSpec
from tally.sources import generators, store
from tally.streaming import monitor
from tally.streaming.incremental import DeltaLog


def test_stateful_monitor_equals_batch(spark, data, tmp_path):
    spark.read.parquet(f"{data}/events.parquet").repartition(3).write.parquet(str(tmp_path / "in"))
    schema = spark.read.parquet(str(tmp_path / "in")).schema
    one = monitor.packets(spark.read.parquet(str(tmp_path / "in")).coalesce(1))
    one.sortWithinPartitions("ts").write.parquet(str(tmp_path / "ordered"))
    stream = spark.readStream.schema(one.schema).parquet(str(tmp_path / "ordered"))
    q = monitor.stateful(stream, threshold=8).writeStream.format("memory").queryName("verdicts").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert schema
    assert sorted(spark.table("verdicts").collect()) == sorted(monitor.exact_batch(one, threshold=8).collect())


def test_window_group_limit_trims_before_the_exchange(spark, data):
    plan = monitor.exact_batch(monitor.packets(spark.read.parquet(f"{data}/events.parquet")))._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan


def test_deltas_are_idempotent_and_visible_by_epoch(spark, tmp_path):
    spec = FilterSpec(16, 8, 2)
    log = DeltaLog(spark, str(tmp_path / "log"), spec)
    write = log.apply_batch("k")
    a, b = (spark.range(n).select((F.col("id") % 7).alias("k")) for n in (50, 30))
    write(a, 0)
    write(b, 1)
    write(b, 1)
    assert [r[0] for e in (0, 1) for r in log.as_of(e).logical.agg(F.sum("cnt")).collect()] == [50, 80]


def test_generators(spark):
    z = generators.zipf_keys(spark, 20_000, universe=10_000)
    top = z.groupBy("key").count().orderBy(F.desc("count")).first()
    assert top.key == 1 and top["count"] > 5_000
    assert generators.uniform_keys(spark, 5_000).select("key").distinct().count() > 4_990
    assert generators.active_set_packets(spark, 5_000, active=100, hot_share=0.5).filter("key = -1").count() > 2_000
    assert generators.power_law_packets(spark, 1_000, keys=50).agg(F.max("key")).first()[0] <= 50
    spark.dataSource.register(generators.PacketSource)
    assert spark.read.format("tally_packets").option("rows", 100).load().count() == 100


def test_formats(spark, tmp_path):
    df = spark.range(20).select(F.col("id").alias("k"))
    for fmt in ("csv", "json", "orc", "parquet"):
        df.write.format(fmt).save(str(tmp_path / fmt))
        f = TallyFilter.build(store.read_keys(spark, fmt, str(tmp_path / fmt), "k bigint"), "k", FilterSpec(16, 8, 2))
        assert f.logical.agg(F.sum("cnt")).first()[0] == 20
