"""Streams whose rows repeat or come late, and states that are forgotten."""

import datetime


from tally.sources.store import stream_files
from tally.streaming import monitor

SCHEMA = "ts timestamp, event_id bigint, id bigint, flag boolean"
START = datetime.datetime(2024, 1, 1, tzinfo=datetime.UTC)


def batches(spark, folder, *parts):
    """One file a batch, in order."""
    for i, rows in enumerate(parts):
        df = spark.createDataFrame([(START + datetime.timedelta(minutes=m), e, k, f) for m, e, k, f in rows], SCHEMA)
        df.coalesce(1).write.mode("append").parquet(folder)
    return stream_files(spark, folder, SCHEMA)


def run(df, name, tmp_path):
    q = df.writeStream.format("memory").queryName(name).option("checkpointLocation", str(tmp_path / name)).outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    return q


def test_repeats_go_and_late_rows_are_counted(spark, tmp_path):
    one = [(0, 1, 5, True), (1, 2, 5, False), (1, 2, 5, False)]
    # late rows are told by the watermark of the batch before, so it needs one batch more
    parts = [one, [(90, 3, 5, True)], [(91, 4, 5, True), (91, 3, 5, True)], [(2, 9, 5, True), (92, 1, 6, True)]]
    s = batches(spark, str(tmp_path / "in"), *parts)
    q = run(monitor.once(s, "10 minutes"), "once", tmp_path)
    # event 3 repeats inside the watermark, event 1 outside; event 9 comes too late
    assert sorted(r.event_id for r in spark.table("once").collect()) == [1, 1, 2, 3, 4]
    assert monitor.dropped_late(q) == 1


def test_state_is_forgotten(spark, tmp_path):
    """Three packets make a verdict; an id that pauses for hours starts anew, unless nothing is forgotten."""
    one = [(0, 1, 7, True), (1, 2, 7, True), (1, 3, 8, True)]
    two = [(600, 4, 9, True)]
    three = [(601, 5, 7, True), (602, 6, 9, True)]
    s = batches(spark, str(tmp_path / "in"), one, two, three)
    run(monitor.stateful(s, window=3, threshold=1), "kept", tmp_path)
    assert [(r.id, r.flagged) for r in spark.table("kept").collect()] == [(7, 3)]
    run(monitor.stateful(s.withWatermark("ts", "5 minutes"), window=3, threshold=1, forget="1 hour"), "forgotten", tmp_path)
    assert spark.table("forgotten").count() == 0

