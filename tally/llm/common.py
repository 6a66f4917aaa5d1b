"""Helpers shared by the corpus operators: shared storage, text arrays, components."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that one vectorised step holds at most (a longer text is a step of its own).
STEP_BYTES = 1 << 18

#: A node with more than this share of all edges is hot.
HOT_SHARE = 1 / 200


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share. A local session that names none gets a temporary one; a cluster must name it."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="tally-shared-")
        spark.sparkContext.setCheckpointDir(found)
    return found


def scratch(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back, which cuts its lineage."""
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def unused(columns: list[str], name: str) -> str:
    """name, longer by underscores until no column has it (whatever its case)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def let(x: Column, f) -> Column:
    """f of x, with x computed once: an expression inside a lambda would be computed for each of its elements."""
    return F.get(F.transform(F.array(x), f), 0)


def entries_upto(a: Column, x: Column, most: int = 1 << 24) -> Column:
    """How many entries of the sorted array a (of up to ``most``) are no larger than x, by halving."""
    bits = F.sequence(F.lit(most.bit_length() - 1), F.lit(0), F.lit(-1))
    go = lambda n, k: (n + F.call_function("shiftleft", F.lit(1), k))
    return F.aggregate(bits, F.lit(0), lambda n, k: F.when((go(n, k) <= F.size(a)) & (F.get(a, go(n, k) - 1) <= x), go(n, k)).otherwise(n))


def has_entry(a: Column, x: Column) -> Column:
    """Whether the sorted array a holds x; null counts as not held."""
    n = entries_upto(a, x)
    return F.coalesce((n > 0) & (F.get(a, n - 1) == x), F.lit(False))


def width(spark: SparkSession, each: int = 4) -> int:
    """Buckets for packed exchanges: a multiple of the session's shuffle partitions."""
    return each * int(spark.conf.get("spark.sql.shuffle.partitions"))


def steps(batches, id_at: int = 0, text_at: int = 1, limit: int = STEP_BYTES):
    """(ids, texts as bytes or None) of consecutive rows, cut so that a step stays small."""
    for batch in batches:
        ids, texts, size = [], [], 0
        for begin in range(0, batch.num_rows, 64):
            part = batch.slice(begin, 64)
            for i, t in zip(part.column(id_at).to_pylist(), part.column(text_at).cast(pa.large_binary()).to_pylist(), strict=True):
                ids.append(i)
                texts.append(t)
                size += len(t or b"")
                if size >= limit:
                    yield ids, texts
                    ids, texts, size = [], [], 0
        if ids:
            yield ids, texts


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser over an array (the constants are the usual published ones)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class WordHasher:
    """64-bit hashes of all words of many texts at once.

    A word is the sum of one drawn value for each byte at each of its places, mixed: no algebra ties the values
    of places together, so words made of equal parts in another order do not meet. ``classes`` maps bytes that
    count as equal to one of them; A-Z count as a-z in any case.
    """

    PLACES = 64

    def __init__(self, separators: bytes = b" \t\n\x0b\x0c\r", seed: int = 11, classes: np.ndarray | None = None):
        table = np.random.default_rng(seed).integers(0, 1 << 64, (self.PLACES, 256), dtype=np.uint64)
        table[:, 65:91] = table[:, 97:123]
        self.table = (table if classes is None else table[:, classes]).ravel()
        self.sep = np.zeros(256, bool)
        self.sep[list(separators)] = True

    def words(self, texts: list[bytes], heads: tuple[int, ...] = ()) -> tuple[np.ndarray, ...]:
        """Hashes of the words in order, len(texts)+1 offsets of the texts into them, and for each n of
        heads the hashes of the words' first n bytes, mixed with n (of whole words where these are shorter)."""
        data = np.frombuffer(b" ".join(texts) + b" ", np.uint8)
        at = np.zeros(len(texts) + 1, np.int64)
        np.cumsum([len(t) + 1 for t in texts], out=at[1:])
        gap = self.sep[data]
        edge = np.flatnonzero(gap[1:] != gap[:-1]) + 1
        if not gap[0]:
            edge = np.concatenate(([0], edge))
        begin, end = edge[0::2], edge[1::2]
        place = np.zeros(len(data), np.int64)
        place[begin] = begin
        place = np.arange(len(data)) - np.maximum.accumulate(place)
        value = self.table[np.minimum(place, self.PLACES - 1) << 8 | data]
        far = np.flatnonzero((place >= self.PLACES) & ~gap)
        if len(far):
            value[far] = mixed(self.table[data[far]] + place[far].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        total = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(value, out=total[1:])
        found = mixed(total[end] - total[begin])
        more = []
        for n in heads:
            cut = np.minimum(begin + n, end)
            more.append(mixed(total[cut] - total[begin] + np.uint64(n)))
        return found, np.searchsorted(begin, at), *more


def rolled(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all k consecutive words."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    rng = np.random.default_rng(1000 + k)
    out = np.zeros(n, np.uint64)
    for j, c in enumerate(rng.integers(1, 1 << 62, k, dtype=np.uint64)):
        out += words[j : j + n] * (c * np.uint64(2) + np.uint64(1))
    return mixed(out)


def components(edges: DataFrame, name: str = "components", rounds: int = 60) -> DataFrame:
    """(node, root): the smallest node reachable from each node of edges(a, b).

    Each partition first shrinks its edges to a forest, twice; then nodes alternately hand their larger and
    smaller neighbours to their least one, until nothing changes. No task and no driver holds a component: a
    node with more than a share of all edges (there are 1 / HOT_SHARE of those at most) gets its least neighbour by
    broadcast, and its edges are dealt over many tasks.
    """

    def forest(batches):
        parent: dict[int, int] = {}

        def top(x):
            while (y := parent.setdefault(x, x)) != x:
                parent[x] = parent[y]
                x = y
            return x

        for batch in batches:
            for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                a, b = top(a), top(b)
                if a != b:
                    parent[max(a, b)] = min(a, b)
        out = [(x, top(x)) for x in list(parent)]
        out = [p for p in out if p[0] != p[1]]
        yield pa.RecordBatch.from_pydict({"a": pa.array([p[0] for p in out], pa.int64()), "b": pa.array([p[1] for p in out], pa.int64())})

    def handed(edges: DataFrame, n: int) -> tuple[DataFrame, DataFrame]:
        """edges(a, b) with m, the least of b and a over the node a; and the (a, m) of all nodes. n: number of edges."""
        least = edges.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("degree")).select("a", F.least("a", "m").alias("m"), "degree")
        few = F.col("degree") <= max(1, int(n * HOT_SHARE))
        hot = least.filter(~few).select("a", F.col("m").alias("hot_m"))
        # hot edges are dealt by both ends and meet nothing there
        by = edges.join(F.broadcast(hot), "a", "left").withColumn("deal", F.when(F.col("hot_m").isNull(), 0).otherwise(1 + F.pmod(F.xxhash64("b"), F.lit(4096))))
        got = by.join(least.filter(few).select("a", "m", F.lit(0).cast("bigint").alias("deal")), ["a", "deal"], "left")
        return got.select("a", "b", F.coalesce("hot_m", "m").alias("m")), least.select("a", "m")

    kind = "a long, b long"
    e = edges.select("a", "b").mapInArrow(forest, kind)
    # nodes with edges of several partitions meet once more before the rounds begin
    e = stored(e.repartition("a").mapInArrow(forest, kind), name)
    before, n = None, e.count()
    for _ in range(rounds):
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        # larger neighbours go to the least one of the whole neighbourhood
        got, least = handed(both, 2 * n)
        e2 = got.filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        e2 = e2.union(least.filter("m < a").select("a", F.col("m").alias("b")))
        # and smaller ones too, so that chains fold up
        got, least = handed(e2, 3 * n)
        e3 = got.select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a > b").union(least.select("a", F.col("m").alias("b"))).distinct()
        e = stored(e3, name)
        # stars stay as they are: every node has one edge, and no edge leaves a root
        now = e.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.xxhash64("b", "a").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before, n = now, now[0]
    else:
        raise RuntimeError("components did not settle")
    roots = e.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()
    return e.select(F.col("a").alias("node"), F.col("b").alias("root")).union(roots)
