"""Counts of character k-grams by stretches of text instead of single grams.

Neighbouring grams overlap in all but one code point, so a gram a row costs many times its text. Here each gram
belongs to its minimizer, the least hash among its inner m-grams; neighbours mostly share one, and a run of such
grams travels as one stretch of k - 1 code points more than it has grams. All copies of a gram have the same
minimizer, hence meet in one group, which cuts the stretches into grams again, fingerprints and counts them.

A fingerprint's high ``shard_bits`` come from the minimizer, the low ones from the gram: groups are ranges of
shards, and none of the counts has to travel again. Edge cases: null texts and texts shorter than k have no grams;
lengths count code points; texts are not changed in any way.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tally.operators.filters import TallyFilter
from tally.plans.spec import FilterSpec

#: Code points of a minimizer.
INNER = 6
#: Bytes of text that are cut at once, and of stretches that a task holds before it sends them.
STEP, HELD = 1 << 19, 20 << 20
#: Grams that are fingerprinted at once.
PIECE = 1 << 18


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser over an array, in place."""
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def rolled(points: np.ndarray, k: int) -> np.ndarray:
    """A 64-bit hash of every k consecutive entries: hashes of twice the length from two of the last, mixed each time,
    so no algebra ties neighbours together; the last step takes two that overlap."""
    h, n = mixed(points.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15)), 1
    while n < k:
        step = min(n, k - n)
        h = mixed(h[: len(h) - step] * np.uint64(0xD6E8FEB86659FD93) + (h[step:] ^ np.uint64(n)))
        n += step
    return h


def least(h: np.ndarray, w: int) -> np.ndarray:
    """The least of every w consecutive entries."""
    n = 1
    while n < w:
        step = min(n, w - n)
        h = np.minimum(h[: len(h) - step], h[step:])
        n += step
    return h


def decoded(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points of UTF-8 bytes, and where each begins (with the end behind the last)."""
    if not (data & 0x80).any():
        return data.astype(np.uint32), np.arange(len(data) + 1)
    at = np.append(np.flatnonzero((data & 0xC0) != 0x80), len(data))
    return np.frombuffer(data.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32), at


def ranges(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """first[i], first[i] + 1, ... for size[i] entries each."""
    to = np.cumsum(size)
    out = np.ones(int(to[-1]) if len(to) else 0, np.int64)
    if len(out):
        out[0] = first[0]
        out[to[:-1]] = first[1:] - first[:-1] - size[:-1] + 1
    return np.cumsum(out)


def strings(data: np.ndarray, first: np.ndarray, end: np.ndarray) -> pa.Array:
    size = end - first
    off = np.zeros(len(size) + 1, np.int64)
    np.cumsum(size, out=off[1:])
    return pa.Array.from_buffers(pa.large_binary(), len(size), [None, pa.py_buffer(off), pa.py_buffer(data[ranges(first, size)])])


def stretches(texts: list[bytes], k: int, shard_bits: int) -> tuple[np.ndarray, pa.Array]:
    """Shards and stretches of the texts' grams; no stretch crosses a text."""
    data = np.frombuffer(b"".join(texts), np.uint8)
    points, at = decoded(data)
    ends = np.searchsorted(at, np.cumsum([len(t) for t in texts]))
    if len(points) < k:
        return np.zeros(0, np.int64), pa.array([], pa.large_binary())
    m = min(INNER, k)
    low = least(rolled(points, m), k - m + 1)
    whole = np.ones(len(low), bool)  # grams inside one text
    for e in ends[:-1]:
        whole[max(e - k + 1, 0) : e] = False
    new = np.ones(len(low), bool)
    new[1:] = (low[1:] != low[:-1]) | (whole[1:] != whole[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(low))
    kept = whole[first]
    first, last = first[kept], last[kept]
    # mixed again: least values are small ones
    shard = (mixed(low[first]) >> np.uint64(64 - shard_bits)).astype(np.int64)
    return shard, strings(data, at[first], at[last + k - 1])


def packed(stretch: pa.Array, n: np.ndarray) -> tuple[bytes, bytes]:
    size = pc.binary_length(stretch).to_numpy().astype("<u4")
    text = b"".join(stretch.to_pylist())
    squeeze = lambda b: len(b).to_bytes(8, "little") + pa.compress(b, "zstd", asbytes=True)
    return squeeze(text), squeeze(np.concatenate([size, n.astype("<u4"), (n >> 32).astype("<u4")]).tobytes())


def unpacked(text: bytes, head: bytes) -> tuple[pa.Array, np.ndarray]:
    loose = lambda b: pa.decompress(b[8:], int.from_bytes(b[:8], "little"), "zstd", asbytes=True)
    size, lo, hi = np.frombuffer(loose(head), "<u4").astype(np.int64).reshape(3, -1)
    off = np.zeros(len(size) + 1, np.int64)
    np.cumsum(size, out=off[1:])
    return pa.Array.from_buffers(pa.large_binary(), len(size), [None, pa.py_buffer(off), pa.py_buffer(loose(text))]), lo + (hi << 32)


def summed(h: np.ndarray, n: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct h in order, with their number or the sums of n."""
    if n is not None:
        by = np.argsort(h, kind="stable")
        h, n = h[by], n[by]
    else:
        h.sort()
    new = np.ones(len(h), bool)
    new[1:] = h[1:] != h[:-1]
    at = np.flatnonzero(new)
    return h[at], np.add.reduceat(n, at) if n is not None and len(at) else np.diff(np.append(at, len(h)))


def hashes(stretch: pa.Array, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all grams of the stretches, shard by minimizer and rest by gram, and each stretch's number of grams."""
    buf, off = stretch.buffers()[2], np.frombuffer(stretch.buffers()[1], np.int64)[stretch.offset : stretch.offset + len(stretch) + 1]
    data = np.frombuffer(buf, np.uint8)[off[0] : off[-1]]
    points, at = decoded(data)
    edge = np.searchsorted(at, off - off[0])
    h = rolled(points, k)
    grams = np.diff(edge) - k + 1
    return h[ranges(edge[:-1], grams)], grams


def gram_filter(df: DataFrame, text: str, k: int, spec: FilterSpec) -> TallyFilter:
    """A tally filter of all k-grams of df's texts, their shards by minimizers."""
    buckets = min(8 * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1 << spec.shard_bits)
    low = spec.p - spec.shard_bits

    def cut(batches):
        held, size = [], 0
        for batch in batches:
            texts, n = [], 0
            for t in batch.column(0).cast(pa.large_binary()).to_pylist():
                texts.append(t)
                n += len(t)
                if n >= STEP:
                    held.append(stretches(texts, k, spec.shard_bits))
                    size += held[-1][1].nbytes
                    texts, n = [], 0
                if size >= HELD:
                    yield from sent(held)
                    held, size = [], 0
            if texts:
                held.append(stretches(texts, k, spec.shard_bits))
                size += held[-1][1].nbytes
        if held:
            yield from sent(held)

    def sent(held):
        shard = np.concatenate([s for s, _ in held])
        every = pa.concat_arrays([x for _, x in held])
        held.clear()
        d = every.dictionary_encode()
        n = np.bincount(d.indices.to_numpy(), minlength=len(d.dictionary))
        of = np.zeros(len(n), np.int64)
        of[d.indices.to_numpy()] = shard  # equal stretches share their minimizer
        by = np.argsort(of, kind="stable")
        of = of[by]
        bucket = of * buckets >> spec.shard_bits
        edge = np.append(np.flatnonzero(np.diff(bucket, prepend=-1)), len(of))
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            stretch = d.dictionary.take(pa.array(by[a:b]))
            text, head = packed(stretch, n[by[a:b]])
            yield pa.RecordBatch.from_pydict({"bucket": pa.array([bucket[a]], pa.int32()), "stretches": pa.array([text], pa.binary()), "head": pa.array([head], pa.binary()), "shards": pa.array([pa.compress(of[a:b].astype("<u4").tobytes(), "zstd", asbytes=True)], pa.binary())})

    def count(table: pa.Table) -> pa.Table:
        parts, shards = [], []
        for text, head, s in zip(*(table.column(c).to_pylist() for c in ("stretches", "head", "shards")), strict=True):
            parts.append(unpacked(text, head))
            shards.append(np.frombuffer(pa.decompress(s, 4 * len(parts[-1][0]), "zstd", asbytes=True), "<u4"))
        every, n, shard = pa.concat_arrays([x for x, _ in parts]), np.concatenate([c for _, c in parts]), np.concatenate(shards)
        parts.clear()
        shards.clear()
        d = every.dictionary_encode()
        total = np.bincount(d.indices.to_numpy(), n, len(d.dictionary)).astype(np.int64)
        of = np.zeros(len(total), np.uint64)
        of[d.indices.to_numpy()] = shard
        held, out = d.dictionary, []
        del every, n, shard, d  # a group's grams take some 200 MB where it is large
        size = pc.binary_length(held).to_numpy()
        for some in (np.flatnonzero(total == 1), np.flatnonzero(total > 1)):
            upto = np.cumsum(size[some])
            # no more grams than bytes
            h, grams, at, full = np.empty(int(upto[-1]) if len(some) else 0, np.uint64), [], 0, 0
            while at < len(some):
                to = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + 4 * PIECE)))
                x, g = hashes(held.take(pa.array(some[at:to])), k)
                h[full : full + len(x)] = x >> np.uint64(64 - low) | np.repeat(of[some[at:to]], g) << np.uint64(low)
                grams.append(g)
                at, full = to, full + len(x)
            if full:
                out.append(summed(h[:full], np.repeat(total[some], np.concatenate(grams)) if total[some[0]] > 1 else None))
        fp, cnt = out[0] if len(out) == 1 else summed(np.concatenate([h for h, _ in out]), np.concatenate([c for _, c in out]))
        return pa.table({"fp": pa.array(fp.astype(np.int64), pa.int64()), "cnt": pa.array(cnt.astype(np.int64), pa.int64())})

    rows = df.filter(F.length(text) >= k).select(text).mapInArrow(cut, "bucket int, stretches binary, head binary, shards binary")
    return TallyFilter(rows.groupBy("bucket").applyInArrow(count, "fp bigint, cnt bigint"), spec)
