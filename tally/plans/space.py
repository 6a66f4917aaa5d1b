"""Space formulas of the structures, as DataFrames."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bits an element at error 2^-b and each structure's usable load; b is a column.
FORMULAS = {
    "bloom": lambda b: b / F.lit(math.log(2)),
    "counting_bloom_26": lambda b: 26 * b / F.lit(math.log(2)),
    "cuckoo": lambda b: (b + 3) / F.lit(0.95),
    "cuckoo_counting_32": lambda b: (b + 3 + 32) / F.lit(0.95),
    "classic_quotient_75": lambda b: (b + 3) / F.lit(0.75),
    "classic_quotient_95": lambda b: (b + 3) / F.lit(0.95),
    "rank_select": lambda b: (b + 2.125) / F.lit(0.95),
    "tally": lambda b: (b + 2.125) / F.lit(0.95),
}


def space_table(spark: SparkSession, bits: int = 20) -> DataFrame:
    """(structure, bits, bits_per_element) for errors 2^-1 .. 2^-bits."""
    grid = spark.range(1, bits + 1).select(F.col("id").cast("int").alias("bits"))
    rows = F.array(*(F.struct(F.lit(k).alias("structure"), F.round(f(F.col("bits").cast("double")), 6).alias("v")) for k, f in FORMULAS.items()))
    return grid.select("bits", F.inline(rows)).select("structure", "bits", F.col("v").alias("bits_per_element"))


def overestimate(spark: SparkSession, delta_bits: int = 9, doublings: int = 8) -> DataFrame:
    """Cost of sizing for 2^i times the real number: one bit a slot here, twice the space for a Bloom filter."""
    i = F.col("id").cast("int")
    d = F.lit(float(delta_bits))
    return spark.range(doublings + 1).select(i.alias("doublings"), F.round((d + i + 2.125) / (d + 2.125), 6).alias("tally_ratio"), F.pow(F.lit(2.0), i).alias("bloom_ratio"))


def fpr_bound(r: int) -> float:
    return 2.0**-r


def fpr_expected(p: int, distinct: int) -> float:
    """Probability that an absent key meets one of the stored fingerprints."""
    return -math.expm1(distinct * math.log1p(-(2.0**-p)))


def tally_bound_bits(n: Column, m: Column, k: Column, delta: float) -> Column:
    """Bits for k distinct of m items under capacity n: 4 r + 2 log2 C for each, C = m / k, r = log2(n / (k delta)), and metadata."""
    r = F.log2(n / (k * F.lit(delta)))
    return k * (4 * r + 2 * F.log2(m / k) + 2.125)


def space_vs_distinct(spark: SparkSession, n: int = 16_000_000, delta_bits: int = 9, steps: int = 16) -> DataFrame:
    """Bits of tally, spectral and counting Bloom filter and count-min sketch for k = n i / steps distinct of n items.

    tally: k fingerprints and counters for n/k copies each; spectral: Bloom cells of counters of that width;
    counting Bloom: cells as wide as the largest count; count-min: ln(1/delta) rows of e n cells of log2 n bits.
    """
    k = (F.col("id") * F.lit(n // steps)).cast("double")
    c = F.lit(float(n)) / k
    cells = F.lit(float(n)) * F.lit(delta_bits / math.log(2))
    tally = (k * (F.lit(float(delta_bits)) + 2.125 + F.when(c > 1, 2 * F.ceil(F.log2(c))).otherwise(0))) / 0.95
    sbf = cells + k * F.lit(float(delta_bits)) * F.ceil(F.log2(c + 1))
    cbf = cells * F.ceil(F.log2(c + 1))
    cms = F.lit(math.ceil(delta_bits * math.log(2)) * math.ceil(math.e * n) * math.ceil(math.log2(n)) * 1.0)
    rows = F.array(*(F.struct(F.lit(s).alias("structure"), F.round(v, 3).alias("bits")) for s, v in (("tally", tally), ("spectral_bloom", sbf), ("counting_bloom", cbf), ("count_min", cms))))
    return spark.range(1, steps + 1).select(k.cast("bigint").alias("distinct"), F.inline(rows))


def cluster_bound(q: int, load: float) -> float:
    """Clusters are shorter than this with high probability: ln(2^q) / (a - ln a - 1)."""
    return q * math.log(2) / (load - math.log(load) - 1)


def metadata_bits(offsets: bool = True) -> float:
    return 2.125 if offsets else 2.0
