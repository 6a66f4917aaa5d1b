"""Rank, select and their relatives on 64-bit words, as columns and over numpy arrays."""

from __future__ import annotations

import functools

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def low_mask(n: Column) -> Column:
    """A word with the n lowest bits set, for n from 0 to 64 (a shift by 64 would wrap)."""
    return F.when(n >= 64, F.lit(-1).cast("bigint")).otherwise(F.call_function("shiftleft", F.lit(1).cast("bigint"), n) - 1)


def rank64(v: Column, i: Column) -> Column:
    """Ones among bits 0..i, inclusive."""
    return F.bit_count(v.bitwiseAND(low_mask(i + 1)))


def select64(v: Column, t: Column) -> Column:
    """Bit number of the t-th one (1-based); -1 for t = 0, 64 where there are fewer.

    Six halvings: at each, the ones of the lower half decide where to go on.
    """
    at, left = F.lit(0), t
    word = v
    for half in (32, 16, 8, 4, 2, 1):
        low = F.bit_count(word.bitwiseAND(F.lit((1 << half) - 1)))
        go = left > low
        at = at + F.when(go, half).otherwise(0)
        left = left - F.when(go, low).otherwise(0)
        word = F.when(go, F.shiftrightunsigned(word, half)).otherwise(word)
    return F.when(t <= 0, -1).when(t > F.bit_count(v), 64).otherwise(at)


def select64_array(v: Column, t: Column) -> Column:
    """The same by listing set bits; compact where words come one by one."""
    ones = F.filter(F.sequence(F.lit(0), F.lit(63)), lambda i: F.getbit(v, i) == 1)
    return F.when(t <= 0, -1).otherwise(F.coalesce(F.try_element_at(ones, t.cast("int")), F.lit(64)))


def rank64_loop(v: Column, i: Column) -> Column:
    """Bit by bit, as the slow arm of comparisons."""
    return F.aggregate(F.sequence(F.lit(0), F.lit(63)), F.lit(0), lambda acc, b: acc + F.when((b <= i) & (F.getbit(v, b) == 1), 1).otherwise(0))


def select64_loop(v: Column, t: Column) -> Column:
    """Bit by bit."""
    seen = F.aggregate(
        F.sequence(F.lit(0), F.lit(63)), F.struct(F.lit(0).alias("n"), F.lit(64).alias("at")),
        lambda acc, b: F.struct((acc["n"] + F.getbit(v, b).cast("int")).alias("n"), F.when((F.getbit(v, b) == 1) & (acc["n"] + 1 == t), b).otherwise(acc["at"]).alias("at")),
    )
    return F.when(t <= 0, -1).otherwise(seen["at"])


def tzcnt64(v: Column) -> Column:
    """Zeros below the lowest one; 64 for 0."""
    lowest = v.bitwiseAND(-v)
    return F.when(v == 0, 64).when(v == F.lit(-(1 << 63)), 63).otherwise(F.bit_count(lowest - 1))


@functools.cache
def byte_select() -> np.ndarray:
    """[byte, t] -> bit of the t-th one (0-based), 8 where there are fewer."""
    out = np.full((256, 8), 8, np.uint8)
    for b in range(256):
        for t, i in enumerate(i for i in range(8) if b >> i & 1):
            out[b, t] = i
    return out


def np_rank(v: np.ndarray, i: np.ndarray) -> np.ndarray:
    i = np.asarray(i, np.int64)
    mask = np.where(i >= 63, np.uint64(0xFFFFFFFFFFFFFFFF), (np.uint64(1) << np.minimum(i + 1, 63).astype(np.uint64)) - np.uint64(1))
    return np.bitwise_count(v.astype(np.uint64) & mask).astype(np.int64)


def np_select(v: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Bit of the t-th one (1-based) of each word; -1 for t <= 0, 64 where there are fewer."""
    by = np.ascontiguousarray(v.astype("<u8")).view(np.uint8).reshape(-1, 8)
    upto = np.cumsum(np.bitwise_count(by), axis=1).astype(np.int64)
    t = np.asarray(t, np.int64)
    byte = (upto < t[:, None]).sum(1)
    ok = (t > 0) & (byte < 8)
    b = np.where(ok, byte, 0)
    row = np.arange(len(t))
    within = t - 1 - np.where(b > 0, upto[row, b - 1], 0)
    bit = byte_select()[by[row, b], np.clip(within, 0, 7)]
    return np.where(t <= 0, -1, np.where(ok, 8 * b + bit, 64))


def np_pdep(v: int, mask: int) -> int:
    """The low bits of v moved to the set places of mask, in order."""
    out, i = 0, 0
    for at in range(64):
        if mask >> at & 1:
            out |= (v >> i & 1) << at
            i += 1
    return out


def np_deposit(v: np.ndarray, mask: np.ndarray) -> np.ndarray:
    """np_pdep of all words at once: the lowest bit left of each v goes to the lowest place left of its mask."""
    v, mask, out = v.astype(np.uint64), mask.astype(np.uint64), np.zeros(len(v), np.uint64)
    one = np.uint64(1)
    while mask.any():
        low = mask & (~mask + one)
        out |= np.where(v & one, low, np.uint64(0))
        v, mask = np.where(low, v >> one, v), mask ^ low
    return out


SQL_FUNCTIONS = (
    "CREATE OR REPLACE TEMPORARY FUNCTION tally_rank64(v BIGINT, i INT) RETURNS INT RETURN bit_count(v & CASE WHEN i >= 63 THEN -1L ELSE shiftleft(1L, i + 1) - 1 END)",
    "CREATE OR REPLACE TEMPORARY FUNCTION tally_quotient(fp BIGINT, r INT) RETURNS BIGINT RETURN shiftright(fp, r)",
    "CREATE OR REPLACE TEMPORARY FUNCTION tally_remainder(fp BIGINT, r INT) RETURNS BIGINT RETURN fp & (shiftleft(1L, r) - 1)",
)


def register(spark) -> None:
    """Offer the word functions to SQL; Catalyst inlines them."""
    for q in SQL_FUNCTIONS:
        spark.sql(q)
