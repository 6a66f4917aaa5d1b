"""Removal of lines that repeat across documents, with two Bloom filters ahead of the exact step.

Pass 1 sets, for each partition, a once-seen filter, and a twice-seen filter for keys that a later document
shows again. Filters of partitions merge without loss: twice = twice | twice' | (once & once'). Their cells are
cut into slices that merge independently, in two steps and batch by batch, so no task holds more than one
slice. Their number follows the bytes of text, from ``MIN_CELLS`` to ``MAX_CELLS``; only the twice-seen filter
goes to all executors, so what is broadcast never exceeds ``MAX_CELLS / 8`` bytes (64 MB). Pass 2 lets only
lines that hit it travel, as 128-bit hashes with their document; a key in two or more documents keeps its lines
in the smallest id. Keys with a thousandth of all suspected lines each, at most a thousand, are broadcast, so no
task gets all holders of one. Pass 3 drops the others. A full filter (beyond some 10 GB of lines at ``MAX_CELLS``; executors
with more memory take a larger ``max_cells``) lets all lines travel to the exact step, and loses nothing.

Edge cases: a null or empty text is one empty line; keys shorter than ``min_chars`` code points always stay;
a key repeated inside one document only stays; rows that share an id are one document; a null id never
counts as a holder and keeps its lines; further columns pass through untouched, but input columns named
kept_text, n_lines or n_dropped are replaced by the results; an empty table gives an empty result.
"""

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tally.llm.common import stored, unused

BLANK = b" \t\n\x0b\x0c\r"
LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
SLICE = 1 << 16
#: Bits of each filter: a power of two of at least an eighth of the bytes of text (some five cells a line), within these.
MIN_CELLS, MAX_CELLS = 1 << 22, 1 << 29
#: Groups in which the partitions' filters merge first.
FIRST_MERGE = 64


def line_keys(text: bytes, min_chars: int) -> list[bytes | None]:
    """The key of each line, None where it is too short to count."""
    out: list[bytes | None] = []
    for line in text.translate(LOWER).split(b"\n"):
        key = line.strip(BLANK)
        size = len(key)
        if size < min_chars or (size < 4 * min_chars and len(key.decode()) < min_chars):
            out.append(None)
        else:
            out.append(key)
    return out


def digest(key: bytes) -> bytes:
    return hashlib.blake2b(key, digest_size=16).digest()


def cells_of(digests: list[bytes], cells: int) -> np.ndarray:
    """Two cells of each hash, both in one slice of the filter."""
    a = np.frombuffer(b"".join(digests), "<u8").reshape(-1, 2)
    piece = a[:, 0] % np.uint64(cells // SLICE) * np.uint64(SLICE)
    return np.stack([piece + (a[:, 1] & np.uint64(SLICE - 1)), piece + (a[:, 1] >> np.uint64(32) & np.uint64(SLICE - 1))], 1).astype(np.int64)


def cells_for(text_bytes: int, max_cells: int) -> int:
    return min(max_cells, max(MIN_CELLS, 1 << max(0, text_bytes // 8 - 1).bit_length()))


def put(bits: np.ndarray, at: np.ndarray) -> None:
    np.bitwise_or.at(bits, at >> 3, (128 >> (at & 7)).astype(np.uint8))


def held(bits: np.ndarray, at: np.ndarray) -> np.ndarray:
    return (bits[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool)


def cut(bits: np.ndarray) -> dict[int, bytes]:
    """Slice -> its bits, as their places where these are fewer bytes."""
    byte = np.flatnonzero(bits)
    row, col = np.nonzero(np.unpackbits(bits[byte]).reshape(-1, 8))
    at = byte[row] * 8 + col
    used, start = np.unique(at // SLICE, return_index=True)
    out = {}
    for s, part in zip(used.tolist(), np.split(at, start[1:]), strict=True) if len(at) else ():
        out[s] = b"s" + (part % SLICE).astype("<u2").tobytes() if 2 * len(part) < SLICE // 8 else b"d" + bits[s * SLICE // 8 : (s + 1) * SLICE // 8].tobytes()
    return out


def join_slices(once: np.ndarray, twice: np.ndarray, o: bytes, t: bytes | None) -> None:
    """Put one more pair of filters of a slice into once and twice, by places where they came so."""
    if t is not None:
        put(twice, np.frombuffer(t, "<u2", offset=1).astype(np.int64)) if t[:1] == b"s" else np.bitwise_or(twice, np.frombuffer(t, np.uint8, offset=1), out=twice)
    if o[:1] == b"s":
        at = np.frombuffer(o, "<u2", offset=1).astype(np.int64)
        put(twice, at[held(once, at)])
        put(once, at)
    else:
        o_ = np.frombuffer(o, np.uint8, offset=1)
        twice |= once & o_
        once |= o_


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 10, cells: int | None = None, max_cells: int = MAX_CELLS) -> DataFrame:
    """docs with kept_text, n_lines and n_dropped added; cells: bits of each filter, a multiple of 65536."""
    spark = docs.sparkSession
    docs = docs.drop("kept_text", "n_lines", "n_dropped")
    rows = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text"))
    if cells is None:
        cells = cells_for(rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0, max_cells)

    def texts_of(batch):
        for begin in range(0, batch.num_rows, 64):
            part = batch.slice(begin, 64)
            yield from zip(part.column(0).to_pylist(), part.column(1).cast(pa.large_binary()).to_pylist(), strict=True)

    def seen(batches):
        once, twice = np.zeros(cells // 8, np.uint8), np.zeros(cells // 8, np.uint8)
        for batch in batches:
            for doc, text in texts_of(batch):
                keys = {k for k in line_keys(text or b"", min_chars) if k is not None}
                if keys and doc is not None:
                    at = cells_of([digest(k) for k in keys], cells)
                    put(twice, at[held(once, at).all(axis=1)].ravel())
                    put(once, at.ravel())
        o, t, part = cut(once), cut(twice), TaskContext.get().partitionId() % FIRST_MERGE
        for some in (list(o)[i : i + 64] for i in range(0, len(o), 64)):
            yield pa.RecordBatch.from_pydict({"slice": pa.array(some, pa.int32()), "part": pa.array([part] * len(some), pa.int32()), "once": pa.array([o[i] for i in some], pa.binary()), "twice": pa.array([t.get(i) for i in some], pa.binary())})

    def merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        once, twice, at = np.zeros(SLICE // 8, np.uint8), np.zeros(SLICE // 8, np.uint8), None
        for batch in batches:
            for i, o, t in zip(batch.column("slice").to_pylist(), batch.column("once").to_pylist(), batch.column("twice").to_pylist(), strict=True):
                at = i
                join_slices(once, twice, o, t)
        yield pa.RecordBatch.from_pydict({"slice": pa.array([at], pa.int32()), "once": pa.array([cut(once).get(0)], pa.binary()), "twice": pa.array([cut(twice).get(0)], pa.binary())})

    kind = "slice int, once binary, twice binary"
    each = rows.mapInArrow(seen, "slice int, part int, once binary, twice binary").groupBy("slice", "part").applyInArrow(merged, kind)
    filters = each.groupBy("slice").applyInArrow(merged, kind).select("slice", "twice").toArrow()
    bits = np.zeros((cells // SLICE, SLICE // 8), np.uint8)
    for s, t in zip(filters.column("slice").to_pylist(), filters.column("twice").to_pylist(), strict=True):
        if t is not None:
            join_slices(np.zeros(SLICE // 8, np.uint8), bits[s], b"s", t)
    filt = spark.sparkContext.broadcast(bits.reshape(-1))

    def suspects(batches):
        again = filt.value
        for batch in batches:
            docs_, hi, lo = [], [], []
            for doc, text in texts_of(batch):
                keys = {k for k in line_keys(text or b"", min_chars) if k is not None}
                if not keys or doc is None:
                    continue
                ds = [digest(k) for k in keys]
                for i in np.flatnonzero(held(again, cells_of(ds, cells)).all(axis=1)):
                    docs_.append(doc)
                    hi.append(int.from_bytes(ds[i][:8], "little", signed=True))
                    lo.append(int.from_bytes(ds[i][8:], "little", signed=True))
            yield pa.RecordBatch.from_arrays([pa.array(docs_, pa.int64()), pa.array(hi, pa.int64()), pa.array(lo, pa.int64())], names=["doc", "hi", "lo"])

    hits = stored(rows.mapInArrow(suspects, "doc long, hi long, lo long"), "lines-suspected")
    again = hits.groupBy("hi", "lo").agg(F.min("doc").alias("first"), F.max("doc").alias("last"), F.count("*").alias("n")).filter("first < last").select("hi", "lo", "first", "n")
    again = stored(again, "lines-repeated")
    # a thousandth of all hits or more each: at most a thousand keys
    often = F.col("n") >= max(1_000, hits.count() // 1_000)
    hot, key = F.broadcast(again.filter(often).drop("n")), ["hi", "lo"]
    drops = hits.join(hot, key).union(hits.join(hot, key, "left_anti").join(again.filter(~often).drop("n"), key))
    drops = drops.filter("doc <> first").groupBy("doc").agg(F.collect_set(F.struct("hi", "lo")).alias("gone"))
    doc, hi, lo = (unused(docs.columns, x) for x in ("doc", "hi", "lo"))
    drops = drops.select(F.col("doc").alias(doc), F.col("gone.hi").alias(hi), F.col("gone.lo").alias(lo))
    joined = docs.join(drops, F.col(id_col).cast("long") == F.col(doc), "left").drop(doc)
    schema = docs.select("*").schema.add("kept_text", "string").add("n_lines", "long").add("n_dropped", "long")
    n_in = len(docs.columns)
    text_at = docs.columns.index(text_col)

    def kept(batches):
        for batch in (b.slice(i, 512) for b in batches for i in range(0, b.num_rows, 512)):
            texts, n_lines, n_dropped = [], [], []
            for text, hi, lo in zip(batch.column(text_at).cast(pa.large_binary()).to_pylist(), batch.column(n_in).to_pylist(), batch.column(n_in + 1).to_pylist(), strict=True):
                text = text or b""
                if not hi:
                    texts.append(text)
                    n_lines.append(text.count(b"\n") + 1)
                    n_dropped.append(0)
                    continue
                gone = {a.to_bytes(8, "little", signed=True) + b.to_bytes(8, "little", signed=True) for a, b in zip(hi, lo, strict=True)}
                lines = text.split(b"\n")
                stay = [line for line, key in zip(lines, line_keys(text, min_chars), strict=True) if key is None or digest(key) not in gone]
                texts.append(b"\n".join(stay))
                n_lines.append(len(lines))
                n_dropped.append(len(lines) - len(stay))
            yield pa.RecordBatch.from_arrays([*batch.columns[:n_in], pa.array(texts, pa.binary()).cast(pa.string()), pa.array(n_lines, pa.int64()), pa.array(n_dropped, pa.int64())], names=schema.names)

    return joined.mapInArrow(kept, schema)
