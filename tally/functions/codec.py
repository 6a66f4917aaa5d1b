"""Counts inside slots: one remainder and its count as a sequence of r-bit values.

Fixed values of the encoding, for remainder x and count C:
  x > 0:  C = 1: x.  C = 2: x x.  C >= 3: x, digits of C - 3, x.
          Base 2^r - 2, symbols 1..2^r - 1 without x; a 0 goes first if the top symbol is not below x.
  x = 0:  C = 1, 2, 3: that many zeros.  C >= 4: 0, digits of C - 4, 0 0.  Base 2^r - 1, symbols 1..2^r - 1.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column
from pyspark.sql import functions as F

LIMIT = 1 << 62


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser over an array (the constants are the usual published ones)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(base: int) -> list[int]:
    out = [1]
    while out[-1] * base < LIMIT:
        out.append(out[-1] * base)
    return out


def n_digits(v: Column, base: int) -> Column:
    """Digits of v >= 0, at least one; by comparison with powers, without logarithms."""
    return F.lit(1) + sum((F.when(v >= p, 1).otherwise(0) for p in powers(base)[1:]), F.lit(0))


def encode_count(x: Column, c: Column, r: int) -> Column:
    """array<bigint> of the slots of remainder x with count c; r >= 2."""
    x, c = x.cast("bigint"), c.cast("bigint")

    def body(v, base):
        pw = F.array(*(F.lit(p).cast("bigint") for p in powers(base)))
        return F.transform(F.sequence(n_digits(v, base) - 1, F.lit(0), F.lit(-1)), lambda i: exact_div(v, F.get(pw, i)) % F.lit(base))

    big = F.transform(body(F.greatest(c - 3, F.lit(0)), (1 << r) - 2), lambda d: F.when(d + 1 < x, d + 1).otherwise(d + 2))
    big = F.when(F.element_at(big, 1) >= x, F.concat(F.array(F.lit(0).cast("bigint")), big)).otherwise(big)
    zero = F.array(F.lit(0).cast("bigint"))
    nil = F.transform(body(F.greatest(c - 4, F.lit(0)), (1 << r) - 1), lambda d: d + 1)
    return (
        F.when((x == 0) & (c <= 3), F.array_repeat(x, c.cast("int")))
        .when(x == 0, F.concat(zero, nil, zero, zero))
        .when(c <= 2, F.array_repeat(x, c.cast("int")))
        .otherwise(F.concat(F.array(x), big, F.array(x)))
    )


def exact_div(a: Column, b: Column) -> Column:
    """Integer quotient of bigints, without a detour over doubles."""
    return F.call_function("div", a, b)


def count_slots(x: Column, c: Column, r: int) -> Column:
    """How many slots encode_count takes, without making them."""
    v, base = c - 3, (1 << r) - 2
    n = n_digits(v, base)
    pw = F.array(*(F.lit(p).cast("bigint") for p in powers(base)))
    top = exact_div(v, F.get(pw, n - 1))
    sym = F.when(top + 1 < x, top + 1).otherwise(top + 2)
    some = n + 2 + F.when(sym >= x, 1).otherwise(0)
    return F.when((x == 0) & (c <= 3), c).when(x == 0, n_digits(c - 4, (1 << r) - 1) + 3).when(c <= 2, c).otherwise(some).cast("bigint")


def encode(x: int, c: int, r: int) -> list[int]:
    """The same on plain integers."""

    def body(v, base):
        out = [v % base]
        while v := v // base:
            out.append(v % base)
        return out[::-1]

    if x == 0:
        return [0] * c if c <= 3 else [0, *(d + 1 for d in body(c - 4, (1 << r) - 1)), 0, 0]
    if c <= 2:
        return [x] * c
    sym = [d + 1 if d + 1 < x else d + 2 for d in body(c - 3, (1 << r) - 2)]
    return [x, *([0] if sym[0] >= x else []), *sym, x]


def decode(values: list[int], r: int) -> list[tuple[int, int]]:
    """(remainder, count) pairs of a run. A value not above the one before it opens a counter; for a leading
    zero the whole run is searched for the double zero that closes one."""
    out, i, n = [], 0, len(values)
    if n and values[0] == 0:
        pair = next((j for j in range(1, n - 1) if values[j] == values[j + 1] == 0), 0)
        if pair == 1:
            out.append((0, 3))
            i = 3
        elif pair:
            v = 0
            for d in values[1:pair]:
                v = v * ((1 << r) - 1) + d - 1
            out.append((0, v + 4))
            i = pair + 2
        else:
            i = 2 if n > 1 and values[1] == 0 else 1
            out.append((0, i))
    while i < n:
        x = values[i]
        if i + 1 == n or values[i + 1] > x:
            out.append((x, 1))
            i += 1
        elif values[i + 1] == x:
            out.append((x, 2))
            i += 2
        else:
            j, v = i + 1, 0
            while values[j] != x:
                if not (values[j] == 0 and j == i + 1):
                    v = v * ((1 << r) - 2) + (values[j] - 1 if values[j] < x else values[j] - 2)
                j += 1
            out.append((x, v + 3))
            i = j + 1
    return out


def np_encode(x: np.ndarray, c: np.ndarray, r: int) -> tuple[np.ndarray, np.ndarray]:
    """Slots of all remainders x with counts c side by side, and how many each takes; digit by digit over all at once."""
    x, c = x.astype(np.int64), c.astype(np.int64)
    some = x > 0
    base, tail = np.where(some, (1 << r) - 2, (1 << r) - 1), np.where(some, 1, 2)
    big = c >= np.where(some, 3, 4)
    v = np.where(big, c - np.where(some, 3, 4), 0)
    n, top = np.ones(len(x), np.int64), v.copy()
    while (more := top >= base).any():
        n += more
        top = np.where(more, top // base, top)
    symbol = lambda d, i: d + 1 + (some[i] & (d + 1 >= x[i]))
    lead = big & some & (symbol(top, slice(None)) >= x)
    width = np.where(big, n + lead + 1 + tail, c)
    end = np.cumsum(width)
    out = np.zeros(end[-1] if len(end) else 0, np.int64)
    out[end - width] = x
    double = np.flatnonzero(some & (c >= 2))
    out[end[double] - 1] = x[double]
    live, at = np.flatnonzero(big), 0
    v = v[live]
    while len(live):
        out[end[live] - 1 - tail[live] - at] = symbol(v % base[live], live)
        v, at = v // base[live], at + 1
        stay = at < n[live]
        live, v = live[stay], v[stay]
    return out, width


def np_decode(v: np.ndarray, first: np.ndarray, last: np.ndarray, r: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(run, remainder, count) of all runs v[first..last], in order; one step decodes an entry of every run."""
    at, base = first.astype(np.int64), (1 << r) - 2
    out = []
    # a leading zero: the double zero that closes its counter decides
    zero = np.flatnonzero(v[at] == 0) if len(at) else np.zeros(0, np.int64)
    if len(zero):
        pair, j, look = np.zeros(len(zero), np.int64), 1, np.arange(len(zero))
        while len(look):
            look = look[at[zero[look]] + j < last[zero[look]]]
            p = at[zero[look]] + j
            hit = (v[p] == 0) & (v[p + 1] == 0)
            pair[look[hit]] = j
            look, j = look[~hit], j + 1
        start = at[zero]
        second = v[np.minimum(start + 1, len(v) - 1)] == 0
        count = np.where(pair == 1, 3, np.where((start < last[zero]) & second, 2, 1))
        value, digit = np.zeros(len(zero), np.int64), 1
        while len(inner := np.flatnonzero(pair > max(digit, 1))):
            value[inner] = value[inner] * (base + 1) + v[start[inner] + digit] - 1
            digit += 1
        count = np.where(pair > 1, value + 4, count)
        out.append((zero, np.zeros(len(zero), np.int64), count))
        at = at.copy()
        at[zero] += np.where(pair > 0, pair + 2, count)
    live = np.flatnonzero(at <= last)
    while len(live):
        i = at[live]
        x, more = v[i], i < last[live]
        y = v[np.minimum(i + 1, len(v) - 1)]
        count = np.where(more & (y == x), 2, 1)
        step = count.copy()
        open_ = np.flatnonzero(more & (y < x))
        if len(open_):
            j, value, todo = i[open_] + 1, np.zeros(len(open_), np.int64), np.arange(len(open_))
            begin = j.copy()
            while len(todo):
                w = v[j[todo]]
                todo, w = todo[w != x[open_[todo]]], w[w != x[open_[todo]]]
                digit = (w != 0) | (j[todo] != begin[todo])
                d = todo[digit]
                value[d] = value[d] * base + w[digit] - np.where(w[digit] < x[open_[d]], 1, 2)
                j[todo] += 1
            count[open_], step[open_] = value + 3, j - i[open_] + 1
        out.append((live, x, count))
        at[live] += step
        live = live[at[live] <= last[live]]
    if not out:
        return (np.zeros(0, np.int64),) * 3
    run, rem, cnt = (np.concatenate(c) for c in zip(*out, strict=True))
    by = np.lexsort((rem, run))
    return run[by], rem[by], cnt[by]


def encode_batch(x: np.ndarray, c: np.ndarray, r: int) -> pa.Array:
    """Slots of each count as a list."""
    values, width = np_encode(x, c, r)
    return pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(width))).astype(np.int32)), pa.array(values, pa.int64()))


def runs_of(runs: pa.Array, r: int) -> pa.Array:
    """The (rem, cnt) entries of each run, given as a list of slots; null for null."""
    size = pc.fill_null(pc.list_value_length(runs), 0).to_numpy().astype(np.int64)
    end = np.cumsum(size)
    some = np.flatnonzero(size)
    run, x, c = np_decode(runs.flatten().to_numpy(zero_copy_only=False).astype(np.int64), (end - size)[some], end[some] - 1, r)
    edges = np.concatenate(([0], np.cumsum(np.bincount(some[run], minlength=len(size))))).astype(np.int32)
    entries = pa.StructArray.from_arrays([pa.array(x), pa.array(c)], ["rem", "cnt"])
    return pa.ListArray.from_arrays(pa.array(edges), entries, mask=pc.is_null(runs)) if runs.null_count else pa.ListArray.from_arrays(pa.array(edges), entries)


def decode_run(r: int):
    """An Arrow UDF: array<bigint> -> array<struct<rem, cnt>>, all runs of a batch side by side."""

    @F.arrow_udf("array<struct<rem:bigint,cnt:bigint>>")
    def run(v: pa.Array) -> pa.Array:
        return runs_of(v, r)

    return run
