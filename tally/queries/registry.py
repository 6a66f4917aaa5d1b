"""The registry, table access, fixtures, and the SQL fragments that oracles share."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tally.functions.codec import powers
from tally.operators.kgrams import words
from tally.plans.spec import FilterSpec, spec_for

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


# -- fixtures: (DataFrame, SQL) twins -------------------------------------------------------------------------

ORD = "SELECT o_orderkey AS key FROM orders"
ABSENT = "SELECT -1 - o_orderkey AS key FROM orders"
PART = "SELECT l_partkey AS key, l_orderkey, l_linenumber FROM lineitem"
LORD = "SELECT l_orderkey AS key FROM lineitem"
WORDS = "SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS key FROM documents"


def orders(s, d):
    return t(s, d, "orders").select(F.col("o_orderkey").alias("key"))


def absent(s, d):
    return t(s, d, "orders").select((-1 - F.col("o_orderkey")).alias("key"))


def parts(s, d):
    return t(s, d, "lineitem").select(F.col("l_partkey").alias("key"), "l_orderkey", "l_linenumber")


def lorders(s, d):
    return t(s, d, "lineitem").select(F.col("l_orderkey").alias("key"))


def doc_words(s, d):
    return words(t(s, d, "documents")).select("doc_id", F.col("word").alias("key"))


#: Specs of the fixtures: unique keys, mid counts, Zipf words. Least sizes, which the SQL has; ``sized`` fits them to a table.
S_ORD = FilterSpec(23, 14, 4, "md5_60", n=15_000)
S_UNARY = FilterSpec(23, 14, 4, "md5_60", counters=False, n=15_000)
S_PART = FilterSpec(20, 12, 3, "md5_60", n=2_000)
S_PARTU = FilterSpec(20, 12, 3, "md5_60", counters=False, n=2_000)
S_WORD = FilterSpec(26, 17, 4, "md5_60", n=100_000)


def n_keys(df: DataFrame, *key: str) -> int:
    return df.agg(F.countDistinct(*(key or ("key",)))).first()[0]


def sized(spec: FilterSpec, df: DataFrame, *key: str) -> FilterSpec:
    """spec with room for all keys of df at its error, and for its own n at least."""
    n = n_keys(df, *key)
    if n <= spec.n:
        return spec
    out = spec_for(n, spec.delta, flavour=spec.flavour, seed=spec.seed, counters=spec.counters)
    return replace(out, shard_bits=max(spec.shard_bits, out.shard_bits))


def ord_spec(s, d):
    return sized(S_ORD, orders(s, d))


def unary_spec(s, d):
    return sized(S_UNARY, orders(s, d))


def part_spec(s, d):
    return sized(S_PART, parts(s, d))


def partu_spec(s, d):
    return sized(S_PARTU, parts(s, d))


def word_spec(s, d):
    return sized(S_WORD, doc_words(s, d))


# -- SQL fragments --------------------------------------------------------------------------------------------


def H(key: str, start: int = 1) -> str:
    return f"('0x' || substr(md5(({key})::VARCHAR), {start}, 15))::BIGINT"


def FP(key: str, p: int) -> str:
    return f"({H(key)} >> {60 - p})"


def counts(src: str, p: int, where: str = "TRUE", key: str = "key") -> str:
    """Sub-select (fp, cnt)."""
    return f"(SELECT {FP(key, p)} AS fp, count(*)::BIGINT AS cnt FROM ({src}) WHERE {key} IS NOT NULL AND ({where}) GROUP BY 1)"


def pw(base: int) -> str:
    return "[" + ", ".join(f"{x}::BIGINT" for x in powers(base)) + "]"


def ndig(v: str, base: int) -> str:
    return f"(1 + len(list_filter({pw(base)}[2:], lambda z: z <= ({v}))))"


def digs(v: str, base: int) -> str:
    return f"list_transform(range({ndig(v, base)} - 1, -1, -1), lambda i: (({v}) // ({pw(base)})[i + 1]) % {base})"


def nslots(x: str, c: str, r: int) -> str:
    b, z = (1 << r) - 2, (1 << r) - 1
    top = f"((({c}) - 3) // ({pw(b)})[{ndig(f'({c}) - 3', b)}])"
    return f"(CASE WHEN {x} = 0 AND {c} <= 3 THEN {c} WHEN {x} = 0 THEN {ndig(f'({c}) - 4', z)} + 3 WHEN {c} <= 2 THEN {c} ELSE {ndig(f'({c}) - 3', b)} + 2 + CASE WHEN (CASE WHEN {top} + 1 < {x} THEN {top} + 1 ELSE {top} + 2 END) >= {x} THEN 1 ELSE 0 END END)::BIGINT"


def enc(x: str, c: str, r: int) -> str:
    """Encoded slots as a list, for columns x and c."""
    b, z = (1 << r) - 2, (1 << r) - 1
    sym = f"list_transform({digs(f'({c}) - 3', b)}, lambda g: CASE WHEN g + 1 < {x} THEN g + 1 ELSE g + 2 END)"
    return (
        f"CASE WHEN {x} = 0 AND {c} <= 3 THEN list_transform(range({c}), lambda i: 0::BIGINT) WHEN {x} = 0 THEN list_concat(list_concat([0::BIGINT], list_transform({digs(f'({c}) - 4', z)}, lambda g: g + 1)), [0::BIGINT, 0::BIGINT])"
        f" WHEN {c} <= 2 THEN list_transform(range({c}), lambda i: {x}) ELSE list_concat(list_concat([{x}], list_concat(CASE WHEN ({sym})[1] >= {x} THEN [0::BIGINT] ELSE []::BIGINT[] END, {sym})), [{x}]) END"
    )


def layout_ctes(fps: str, spec: FilterSpec) -> str:
    """CTEs s (shard, quot, rem, cnt, w) and runs (shard, quot, width, start, run_end)."""
    low, r = spec.q - spec.shard_bits, spec.r
    w = nslots("rem", "cnt", r) if spec.counters else "cnt"
    return f"""s0 AS (SELECT (fp >> {spec.p - spec.shard_bits})::INT AS shard, (fp >> {r}) & {(1 << low) - 1} AS quot, fp & {(1 << r) - 1} AS rem, cnt FROM {fps}),
s AS (SELECT *, {w} AS w FROM s0),
g AS (SELECT shard, quot, sum(w)::BIGINT AS width FROM s GROUP BY shard, quot),
p1 AS (SELECT *, (sum(width) OVER (PARTITION BY shard ORDER BY quot) - width)::BIGINT AS sb FROM g),
p2 AS (SELECT *, sb + max(quot - sb) OVER (PARTITION BY shard ORDER BY quot) AS start FROM p1),
runs AS (SELECT shard, quot, width, start, start + width - 1 AS run_end FROM p2)"""


def bloom_pos(key: str, k: int, m: int) -> str:
    return "[" + ", ".join(f"({H(key)} % {m} + {i} * ({H(key, 16)} % {m})) % {m}" for i in range(k)) + "]"
