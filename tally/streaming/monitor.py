"""Event monitor: at an id's 25th packet it is judged by how many of its packets were flagged.

``exact_batch`` ranks packets (the optimiser trims each id to its first packets ahead of the exchange),
``stateful`` keeps (seen, flagged) per id in a stream, ``with_filters`` counts in two tally filters, of ids and
of flagged ids, which see counts and no order.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from tally.operators.filters import TallyFilter
from tally.plans.spec import FilterSpec


def packets(events: DataFrame) -> DataFrame:
    """(ts, event_id, id, flag) from the events table; ts gets a zone, which watermarks need."""
    return events.select(F.col("ts").cast("timestamp").alias("ts"), "event_id", F.col("user_id").alias("id"), (F.col("event_type") == "error").alias("flag"))


def exact_batch(df: DataFrame, window: int = 25, threshold: int = 20) -> DataFrame:
    """(id, flagged, anomalous) of ids with at least window packets."""
    w = Window.partitionBy("id").orderBy("ts", "event_id")
    first = df.withColumn("rn", F.row_number().over(w)).filter(F.col("rn") <= window)
    out = first.groupBy("id").agg(F.count("*").alias("n"), F.sum(F.col("flag").cast("bigint")).alias("flagged"))
    return out.filter(F.col("n") == window).select("id", "flagged", (F.col("flagged") > threshold).alias("anomalous"))


def stateful(stream: DataFrame, window: int = 25, threshold: int = 20, forget: str | None = None) -> DataFrame:
    """The same from a stream, one row an id, when its packet number ``window`` arrives. Within a batch, ts decides.

    With ``forget`` (an interval such as "2 hours") the stream needs a watermark on ts, and the state of an id whose
    packets are that far behind it goes; packets later than that start anew.
    """
    ms = None if forget is None else int(pd.Timedelta(forget).total_seconds() * 1000)

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        n, flagged, until = state.get if state.exists else (0, 0, 0)
        if ms is not None:
            parts, now = list(parts), state.getCurrentWatermarkMs()
            if until and until < now:  # packets came in the very batch in which the state would have gone
                n, flagged = 0, 0
            until = max(now, int(max(p.ts.max() for p in parts).timestamp() * 1000)) + ms
            state.update((n, flagged, until))
            state.setTimeoutTimestamp(until)
        if n >= window:
            return
        rows = pd.concat(list(parts)).sort_values(["ts", "event_id"]).head(window - n)
        n, flagged = n + len(rows), flagged + int(rows.flag.sum())
        state.update((n, flagged, until))
        if n == window:
            yield pd.DataFrame({"id": [key[0]], "flagged": [flagged], "anomalous": [flagged > threshold]})

    return stream.groupBy("id").applyInPandasWithState(step, "id bigint, flagged bigint, anomalous boolean", "n bigint, flagged bigint, until bigint", "append", GroupStateTimeout.NoTimeout if ms is None else GroupStateTimeout.EventTimeTimeout)


def with_filters(df: DataFrame, spec: FilterSpec, window: int = 25, threshold: int = 20) -> DataFrame:
    """(id, n, flagged, anomalous) by filter counts over a whole batch: flagged is scaled to window packets."""
    seen = TallyFilter.build(df, "id", spec)
    bad = TallyFilter.build(df.filter("flag"), "id", spec)
    ids = df.select("id").distinct()
    n = seen.count(ids, "id").select("id", F.col("est").alias("n"))
    out = n.join(bad.count(ids, "id").select("id", F.col("est").alias("flagged")), "id")
    return out.filter(F.col("n") >= window).withColumn("anomalous", F.col("flagged") * window > F.col("n") * threshold)


def quality(got: DataFrame, exact: DataFrame) -> DataFrame:
    """One row: detected, missed and wrong anomalies of got against exact."""
    j = exact.select("id", F.col("anomalous").alias("t")).join(got.select("id", F.col("anomalous").alias("g")), "id", "full_outer")
    t, g = F.coalesce("t", F.lit(False)), F.coalesce("g", F.lit(False))
    n = lambda c: F.sum(c.cast("bigint"))
    return j.agg(n(t & g).alias("detected"), n(t & ~g).alias("missed"), n(~t & g).alias("wrong"))


def tumbling(df: DataFrame, every: str, watermark: str | None = None) -> DataFrame:
    """(window_start, id, n) counts; a stream gets its watermark first."""
    df = df.withWatermark("ts", watermark) if watermark else df
    return df.groupBy(F.window("ts", every).alias("w"), "id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("window_start"), "id", "n")


def once(stream: DataFrame, watermark: str, key: str = "event_id") -> DataFrame:
    """The stream without repeats of a key inside the watermark."""
    return stream.withWatermark("ts", watermark).dropDuplicatesWithinWatermark([key])


def dropped_late(query) -> int:
    """Rows that came too late for the query's watermark so far."""
    return sum(o["numRowsDroppedByWatermark"] for p in query.recentProgress for o in p["stateOperators"])
