"""Key generators: uniform, Zipf, power-law packets, rotating active set; batch frames and a Data Source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from tally.functions.hashing import hex_bits


def unit(seed: int, *more):
    """A number in [0, 1) that depends on id and seed alone."""
    return F.pmod(F.xxhash64("id", F.lit(seed), *more), F.lit(1 << 52)) / F.lit(float(1 << 52))


def portable_unit(id_, seed: int):
    """The same by md5, as any SQL engine has it."""
    return hex_bits(F.concat(id_.cast("string"), F.lit(f":{seed}"))) / F.lit(float(1 << 60))


def power_law_key(id_, keys: int, s: float = 1.3, seed: int = 1):
    """A key of a static set for each packet number."""
    top = 1 - float(keys) ** (1 - s)
    return F.floor(F.pow(1 - portable_unit(id_, seed) * F.lit(top), F.lit(1 / (1 - s)))).cast("bigint")


def active_set_key(id_, n: int, active: int, turnover: float = 4.0, seed: int = 1):
    """A key of an active set that moves on with the packet number, the middle of the set most often."""
    bell = (portable_unit(id_, seed) + portable_unit(id_, seed + 1) + portable_unit(id_, seed + 2)) / 3
    return F.floor(id_ / F.lit(float(max(n, 1))) * F.lit(turnover * active) + bell * active).cast("bigint")


def uniform_keys(spark: SparkSession, n: int, seed: int = 1, universe: int = 1 << 62) -> DataFrame:
    return spark.range(n).select("id", F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(universe)).alias("key"))


def zipf_keys(spark: SparkSession, n: int, s: float = 1.5, universe: int = 201_000_000, seed: int = 1) -> DataFrame:
    """Ranks by the inverse of the continuous law: mass below x grows as 1 - x^(1-s)."""
    u = unit(seed)
    top = 1 - float(universe) ** (1 - s)
    return spark.range(n).select("id", F.floor(F.pow(1 - u * F.lit(top), F.lit(1 / (1 - s)))).cast("bigint").alias("key"))


def power_law_packets(spark: SparkSession, n: int, keys: int = 100_000, s: float = 1.3, flagged: float = 0.2, seed: int = 1) -> DataFrame:
    """(id, key, flag) over a static set of keys."""
    return zipf_keys(spark, n, s, keys, seed).select("id", "key", (unit(seed + 1) < flagged).alias("flag"))


def active_set_packets(spark: SparkSession, n: int, active: int = 128_000, turnover: float = 4.0, hot_share: float = 0.0, seed: int = 1) -> DataFrame:
    """(id, key, flag): a window of active keys moves on with time, the middle ones most often; hot_share goes to one key."""
    bell = (unit(seed) + unit(seed + 1) + unit(seed + 2)) / 3
    drift = F.col("id") / F.lit(float(max(n, 1))) * F.lit(turnover * active)
    key = F.floor(drift + bell * active).cast("bigint")
    return spark.range(n).select("id", F.when(unit(seed + 3) < hot_share, F.lit(-1).cast("bigint")).otherwise(key).alias("key"), (unit(seed + 4) < 0.2).alias("flag"))


class _Part(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class PacketReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.keys, self.parts, self.seed = int(options.get("rows", 1000)), int(options.get("keys", 100)), int(options.get("parts", 4)), int(options.get("seed", 1))

    def partitions(self):
        cut = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [_Part(a, b) for a, b in zip(cut, cut[1:])]

    def read(self, part):
        import numpy as np
        import pyarrow as pa

        from tally.functions.codec import mixed

        for lo in range(part.lo, part.hi, 65_536):
            i = np.arange(lo, min(lo + 65_536, part.hi), dtype=np.uint64)
            u, v = (mixed(i * np.uint64(2) + np.uint64(j) + mixed(np.array([self.seed], np.uint64))) / 2.0**64 for j in (0, 1))
            yield pa.RecordBatch.from_arrays([pa.array(i.astype(np.int64)), pa.array((self.keys**u).astype(np.int64)), pa.array(v < 0.2)], names=["event_id", "id", "flag"])


class PacketSource(DataSource):
    """spark.dataSource.register(PacketSource); spark.read.format("tally_packets").option("rows", n)."""

    @classmethod
    def name(cls) -> str:
        return "tally_packets"

    def schema(self) -> str:
        return "event_id bigint, id bigint, flag boolean"

    def reader(self, schema):
        return PacketReader(self.options)
