"""The filters in SQL: functions on words and counters, an aggregate that packs a shard, a table function that reads it, views.

    register(spark)                        # tally_rank64, ..., tally_pack, tally_unpack
    publish(f, "parts")                    # views tally_parts (fp, cnt) and tally_parts_packed (shard, packed)
    SELECT u.* FROM tally_parts_packed p, LATERAL tally_unpack(p.packed) u

All run on Arrow batches. ``tally_pack`` holds one group at a time: group by shard, which spec_for bounds.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tally.functions import bits
from tally.functions.codec import encode_batch, runs_of
from tally.operators.filters import TallyFilter
from tally.operators.layout import PackedShard, packed, split
from tally.plans.spec import FilterSpec


def _long(a: pa.Array) -> np.ndarray:
    return a.to_numpy(zero_copy_only=False).astype(np.int64)


def _functions():
    """The Arrow functions by name; a null argument is an error of the caller, as for the word functions."""

    @F.arrow_udf("int")
    def select64(v: pa.Array, t: pa.Array) -> pa.Array:
        return pa.array(bits.np_select(_long(v).view(np.uint64), _long(t)), pa.int32())

    @F.arrow_udf("bigint")
    def pdep64(v: pa.Array, mask: pa.Array) -> pa.Array:
        return pa.array(bits.np_deposit(_long(v).view(np.uint64), _long(mask).view(np.uint64)).view(np.int64))

    @F.arrow_udf("array<bigint>")
    def encode_count(x: pa.Array, c: pa.Array, r: pa.Array) -> pa.Array:
        return encode_batch(_long(x), _long(c), int(r[0].as_py()) if len(r) else 1)

    @F.arrow_udf("array<struct<rem:bigint,cnt:bigint>>")
    def decode(v: pa.Array, r: pa.Array) -> pa.Array:
        return runs_of(v, int(r[0].as_py()) if len(r) else 1)

    @F.arrow_udf("binary")
    def pack(fp: pa.Array, cnt: pa.Array, low: pa.Array, r: pa.Array, counters: pa.Array) -> Any:
        """One shard's blocks: (fp, cnt) pairs of distinct fingerprints, ``low`` bits of quotient inside the shard."""
        f, c = _long(fp), _long(cnt)
        by = np.argsort(f)
        f, c = f[by], c[by]
        low_, r_, k = int(low[0].as_py()), int(r[0].as_py()), bool(counters[0].as_py())
        t = packed(int(f[0] >> (low_ + r_)), f >> r_ & ((1 << low_) - 1), f & ((1 << r_) - 1), c, r_, k)
        t = t.replace_schema_metadata({"low": str(low_), "r": str(r_), "counters": str(int(k))})
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, t.schema) as w:
            w.write_table(t)
        return sink.getvalue().to_pybytes()

    return {"tally_select64": select64, "tally_pdep64": pdep64, "tally_encode_count": encode_count, "tally_decode_run": decode, "tally_pack": pack}


def unpacked(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(fingerprints, counts) that tally_pack packed."""
    t = pa.ipc.open_stream(blob).read_all()
    at = {k.decode(): int(v) for k, v in t.schema.metadata.items()}
    q, x, c = PackedShard(t.to_pandas(), at["r"]).enumerate(bool(at["counters"]))
    return (t.column("shard")[0].as_py() << at["low"] | q) << at["r"] | x, c


class Unpack:
    """Table function: the (fp, cnt) of one packed shard."""

    def eval(self, blob: bytes) -> Iterator[tuple[int, int]]:
        if blob is not None:
            f, c = unpacked(blob)
            yield from zip(f.tolist(), c.tolist(), strict=True)


def register(spark: SparkSession) -> None:
    """Offer all functions to SQL."""
    bits.register(spark)
    for name, f in _functions().items():
        spark.udf.register(name, f)
    spark.udtf.register("tally_unpack", F.udtf(Unpack, returnType="fp bigint, cnt bigint"))


def pack_shards(logical: DataFrame, spec: FilterSpec) -> DataFrame:
    """(shard, packed) of a logical filter (fp, cnt), by the aggregate."""
    low = spec.q - spec.shard_bits
    args = [F.lit(low), F.lit(spec.r), F.lit(spec.counters)]
    return split(logical, spec).groupBy("shard").agg(_functions()["tally_pack"]("fp", "cnt", *args).alias("packed"))


def publish(f: TallyFilter, name: str) -> None:
    """Views tally_<name> (fp, cnt) and tally_<name>_packed (shard, packed) of a filter."""
    f.logical.createOrReplaceTempView(f"tally_{name}")
    pack_shards(f.logical, f.spec).createOrReplaceTempView(f"tally_{name}_packed")
