"""Filters over streams: a delta a micro-batch, levels that merge as they fill, reads as of an epoch."""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tally.operators.filters import TallyFilter
from tally.plans.spec import FilterSpec


class DeltaLog:
    """Deltas (epoch, fp, cnt) as Parquet folders epoch=N. A repeated batch overwrites its own folder, so replays count once."""

    def __init__(self, spark: SparkSession, path: str, spec: FilterSpec):
        self.spark, self.path, self.spec = spark, path.rstrip("/"), spec

    def apply_batch(self, key: str):
        def write(batch: DataFrame, epoch: int) -> None:
            TallyFilter.build(batch, key, self.spec).logical.write.mode("overwrite").parquet(f"{self.path}/epoch={epoch}")

        return write

    def as_of(self, epoch: int) -> TallyFilter:
        """What a reader sees after this epoch; later inserts are not yet visible."""
        d = self.spark.read.schema("fp bigint, cnt bigint, epoch int").parquet(self.path).filter(F.col("epoch") <= epoch)
        return TallyFilter(d.groupBy("fp").agg(F.sum("cnt").alias("cnt")), self.spec)


class Cascade:
    """Levels of geometrically growing size: the small one takes inserts and spills into the next by a merge."""

    def __init__(self, spec: FilterSpec, base: int = 1024, fanout: int = 4):
        self.spec, self.base, self.fanout = spec, base, fanout
        self.levels: list[TallyFilter | None] = []

    def insert(self, delta: TallyFilter, size: int | None = None) -> None:
        """Add a delta of about ``size`` entries, counted if not given."""
        carry, n, i = delta, delta.logical.count() if size is None else size, 0
        while True:
            while len(self.levels) <= i:
                self.levels.append(None)
            here = self.levels[i]
            carry = carry if here is None else here.merge(carry)
            n += getattr(here, "entries", 0)
            if n <= self.base * self.fanout**i:
                carry.entries = n
                self.levels[i] = carry
                return
            self.levels[i] = None
            i += 1

    def filter(self) -> TallyFilter:
        held = [f for f in self.levels if f is not None]
        return functools.reduce(lambda a, b: a.merge(b), held)

    def count(self, probes: DataFrame, key: str) -> DataFrame:
        """Sum of the levels' counts."""
        each = [f.count(probes, key).select("fp", "est").distinct() for f in self.levels if f is not None]
        total = functools.reduce(DataFrame.unionByName, each).groupBy("fp").agg(F.sum("est").alias("est"))
        return probes.withColumn("fp", TallyFilter.fp(key, self.spec)).join(total, "fp", "left")


def partial_then_merge(df: DataFrame, key: str, spec: FilterSpec, capacity: int = 4096) -> DataFrame:
    """(fp, cnt) by small per-task tables that are emitted when full and summed after one exchange."""
    def local(batches):
        held, some = [], 0
        for b in batches:
            one = pc.drop_null(b.column(0)).value_counts()
            held.append((one.field("values").to_numpy(), one.field("counts").to_numpy()))
            some += len(one)
            if some >= capacity:
                yield flush(held)
                held, some = [], 0
        if held:
            yield flush(held)

    def flush(held):
        fp, at = np.unique(np.concatenate([v for v, _ in held]), return_inverse=True)
        cnt = np.bincount(at, np.concatenate([c for _, c in held]), len(fp)).astype(np.int64)
        return pa.RecordBatch.from_pydict({"fp": pa.array(fp, pa.int64()), "cnt": pa.array(cnt, pa.int64())})

    fps = df.select(TallyFilter.fp(key, spec).alias("fp"))
    return fps.mapInArrow(local, "fp bigint, cnt bigint").groupBy("fp").agg(F.sum("cnt").alias("cnt"))
