"""Fingerprints of keys: a p-bit hash, cut into a quotient (high bits) and a remainder (low bits)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def canonical(*cols: Column | str) -> Column:
    """The string that stands for a key; null if any part is null. Parts carry their length, so no two keys share one."""
    cs = [F.col(c) if isinstance(c, str) else c for c in cols]
    one = cs[0].cast("string") if len(cs) == 1 else F.concat_ws("|", *(F.concat(F.length(c.cast("string")).cast("string"), F.lit(":"), c.cast("string")) for c in cs))
    for c in cs if len(cs) > 1 else ():
        one = F.when(c.isNotNull(), one)
    return one


def hex_bits(text: Column, start: int = 1) -> Column:
    """60 bits: fifteen hex digits of the md5 from a 1-based start. The same in every SQL engine."""
    return F.conv(F.substring(F.md5(text), start, 15), 16, 10).cast("bigint")


def hash60(*cols: Column | str, seed: int = 0) -> Column:
    k = canonical(*cols)
    return hex_bits(F.concat(F.lit(f"{seed}:"), k) if seed else k)


def fingerprint(*cols: Column | str, p: int, flavour: str = "xx64", seed: int = 0) -> Column:
    """The p-bit fingerprint; null keys give null. xx64 stays in generated code, md5_60 is portable."""
    if flavour == "md5_60":
        return F.shiftright(hash60(*cols, seed=seed), 60 - p)
    k = canonical(*cols)
    if flavour == "murmur32":
        return F.when(k.isNotNull(), F.shiftrightunsigned(F.hash(k, F.lit(seed)).cast("bigint").bitwiseAND(0xFFFFFFFF), 32 - p))
    return F.when(k.isNotNull(), F.shiftrightunsigned(F.xxhash64(k, F.lit(seed)), 64 - p))


def quotient(fp: Column, r: int) -> Column:
    return F.shiftright(fp, r)


def remainder(fp: Column, r: int) -> Column:
    return fp.bitwiseAND(F.lit((1 << r) - 1))


def positions(key: Column, k: int, m: int, flavour: str = "md5_60") -> Column:
    """k cell numbers below m by double hashing. xx64 stays in generated code, md5_60 is portable."""
    if flavour == "xx64":
        h1, h2 = F.pmod(F.xxhash64(key), F.lit(m)), F.pmod(F.xxhash64(key, F.lit(1)), F.lit(m))
    else:
        h1, h2 = hex_bits(key) % m, hex_bits(key, 16) % m
    return F.array(*((h1 + F.lit(i) * h2) % m for i in range(k)))
