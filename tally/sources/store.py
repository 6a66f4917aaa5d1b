"""Filters on storage: packed blocks or the logical form as Parquet by shard, with the spec beside them."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tally.operators import layout
from tally.operators.filters import RankSelectFilter, TallyFilter
from tally.plans.spec import FilterSpec

SPEC = "p int, q int, shard_bits int, flavour string, seed bigint, counters boolean, n bigint, delta double"


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the folder that spark.checkpoint.dir names; only a local session may go without that setting."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="tally-")
    return f"{found.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def save(f: TallyFilter, path: str, mode: str = "errorifexists") -> None:
    """Blocks sorted inside their shard's files, so row groups prune by block. The spec comes last: without it a folder is unfinished."""
    f.blocks().sortWithinPartitions("shard", "block").write.mode(mode).partitionBy("shard").parquet(f"{path}/blocks")
    s = f.spec
    f.logical.sparkSession.createDataFrame([(s.p, s.q, s.shard_bits, s.flavour, s.seed, s.counters, s.n, float(s.delta))], SPEC).coalesce(1).write.mode(mode).parquet(f"{path}/spec")


def load_spec(spark: SparkSession, path: str) -> FilterSpec:
    r = spark.read.schema(SPEC).parquet(f"{path}/spec").first()
    return FilterSpec(**r.asDict())


def load_blocks(spark: SparkSession, path: str, shards: list[int] | None = None) -> DataFrame:
    b = spark.read.schema("block bigint, offset int, occupieds bigint, runends bigint, remainders binary, shard int").parquet(f"{path}/blocks")
    b = b if shards is None else b.filter(F.col("shard").isin(shards))
    return b.select("shard", "block", "offset", "occupieds", "runends", "remainders")


def load(spark: SparkSession, path: str) -> TallyFilter:
    spec = load_spec(spark, path)
    kind = TallyFilter if spec.counters else RankSelectFilter
    return kind(layout.unpack_blocks(load_blocks(spark, path), spec), spec)


def read_keys(spark: SparkSession, fmt: str, path: str, schema: str, **options) -> DataFrame:
    """Key lists from CSV, JSON, ORC, Parquet or text, always by an explicit schema."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def stream_files(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", per_batch: int = 1) -> DataFrame:
    return spark.readStream.format(fmt).schema(schema).option("maxFilesPerTrigger", per_batch).load(path)
