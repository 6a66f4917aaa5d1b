"""Benchmark decontamination by winnowing. DataFrame functions only.

Of every window of w consecutive k-gram hashes the least is kept, so a shared span of w + k - 1 words always
shares a fingerprint; with w + k - 1 = window, no occurrence of a window is missed. Items shorter than a window
have one fingerprint that any occurrence must show: their first k-gram, or their longest word where they are
shorter than that; texts then show all their k-grams, or words. Texts without a common fingerprint are done, at
any size of the benchmark. The others are stored and compared word by word: all their windows meet those of the
items, and equal ones extend to the words they cover.

The comparison folds A-Z alone. Fingerprints hash each word by itself in small letters, which is a function of
the word as the comparison folds it: equal words always give equal hashes, whatever stands beside them.

Edge cases: a null or empty text has no words and no hits; an item without words or with a null text is ignored;
rows that share an id and a text get equal results, and rows that share only one of them their own; a null id is
an id of its own; an empty benchmark leaves all texts clean; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tally.llm.common import stored

#: What is between words; A-Z, which the fold makes letters, are none of it.
BREAKS = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: The item side is broadcast up to so many windows (about 100 bytes each) and fingerprints, and shuffled beyond.
BROADCAST_ROWS = 200_000


def words(text: Column) -> Column:
    """Words as they stand in the text."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), BREAKS), "")


def folded(text: Column) -> Column:
    return words(F.translate(text, UPPER, LOWER))


def hashed(w: Column) -> Column:
    return F.transform(w, lambda x: F.xxhash64(F.lower(x)))


def grams(h: Column, k: int) -> Column:
    """Hashes of all k consecutive entries, in order."""
    n = F.size(h) - (k - 1)
    return F.when(n > 0, F.transform(F.sequence(F.lit(1), n), lambda i: F.xxhash64(F.slice(h, i, k)))).otherwise(F.array().cast("array<bigint>"))


def winnowed(h: Column, w: int) -> Column:
    """The distinct least hashes of all w consecutive ones; of all, where there are fewer."""
    n = F.size(h) - (w - 1)
    return F.when(n > 0, F.array_distinct(F.transform(F.sequence(F.lit(1), n), lambda i: F.array_min(F.slice(h, i, w))))).when(F.size(h) > 0, F.array(F.array_min(h))).otherwise(F.array().cast("array<bigint>"))


def item_marks(item: DataFrame, k: int, window: int) -> DataFrame:
    """(f) that a text must show to hold a window of item(w); distinct."""
    h = item.select("w", hashed(F.col("w")).alias("h"))
    n = F.size("w")
    longest = F.array_max(F.transform("w", lambda x: F.struct(F.length(x).alias("n"), F.xxhash64(F.array(F.xxhash64(F.lower(x)))).alias("f"))))["f"]
    first = F.xxhash64(F.slice("h", 1, k))
    f = F.when(n >= window, winnowed(grams(F.col("h"), k), window - k + 1)).when(n >= k, F.array(first)).otherwise(F.array(longest))
    return h.select(F.explode(f).alias("f")).distinct()


def text_marks(texts: DataFrame, shortest: set[str], k: int, window: int) -> DataFrame:
    """texts(doc_id, row_hash, text) without text, a row for each fingerprint f of the kinds that the items have.

    Words and hashes are columns of their own: inlined into a lambda they would be computed for each element.
    """
    h = texts.select("doc_id", "row_hash", hashed(words(F.col("text"))).alias("h"))
    h = h.select("doc_id", "row_hash", "h", (grams(F.col("h"), k) if shortest & {"window", "gram"} else F.lit(None).cast("array<bigint>")).alias("g"))
    kinds = {"window": winnowed(F.col("g"), window - k + 1), "gram": F.col("g"), "word": F.transform("h", lambda x: F.xxhash64(F.array(x)))}
    if "gram" in shortest:
        shortest = shortest - {"window"}  # all k-grams hold the least ones
    return h.select("doc_id", "row_hash", F.explode(F.array_distinct(F.concat(*(kinds[x] for x in sorted(shortest))))).alias("f"))


def keyed(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.xxhash64("doc_id", "text").alias("row_hash"), "text")


def contaminated_spans(docs: DataFrame, items: DataFrame, window: int = 10, k: int = 5) -> DataFrame:
    """(doc_id, row_hash, start, length, item_id) of all occurrences of item windows; start counts words from 0."""
    item = stored(items.select("item_id", folded(F.col("text")).alias("w")).filter(F.size("w") > 0), "benchmark-items")
    length = F.least(F.size("w"), F.lit(window))
    parts = item.select("item_id", length.alias("length"), F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - length + 1), lambda i: F.slice("w", i, length))).alias("span")).distinct()
    parts = stored(parts.select("item_id", "length", "span", F.xxhash64("span").alias("h")), "benchmark-windows")
    by_len = {r.length: r["count"] for r in parts.groupBy("length").count().collect()}
    if not by_len:
        return keyed(docs).select("doc_id", "row_hash", F.lit(0).cast("long").alias("start"), F.lit(0).cast("long").alias("length"), F.lit(0).cast("long").alias("item_id")).filter(F.lit(False))
    kinds = {"window" if n == window else "gram" if n >= k else "word" for n in by_len}
    marks = stored(item_marks(item, k, window), "benchmark-marks")
    small = F.broadcast if sum(by_len.values()) <= BROADCAST_ROWS else lambda df: df
    rows = keyed(docs)
    hit = text_marks(rows, kinds, k, window).join(small(marks), "f", "left_semi").select("doc_id", "row_hash").distinct()
    some = rows.join(hit.withColumnsRenamed({"doc_id": "hit_id", "row_hash": "hit_hash"}), F.col("hit_id").eqNullSafe(F.col("doc_id")) & (F.col("hit_hash") == F.col("row_hash")), "left_semi")
    w = stored(some.distinct().select("doc_id", "row_hash", folded(F.col("text")).alias("w")), "decontamination-candidates")
    out = None
    for n in sorted(by_len):
        at = w.select("doc_id", "row_hash", "w", F.posexplode(grams(F.col("w"), n)).alias("start", "h"))
        span = parts.filter(F.col("length") == n).select("item_id", "span", "h")
        met = at.join(small(span), "h").filter(F.slice("w", F.col("start") + 1, F.lit(n)) == F.col("span"))
        met = met.select("doc_id", "row_hash", F.col("start").cast("long").alias("start"), F.lit(n).cast("long").alias("length"), "item_id")
        out = met if out is None else out.unionByName(met)
    return out


def contamination(docs: DataFrame, items: DataFrame, window: int = 10, k: int = 5) -> DataFrame:
    """(doc_id, row_hash, n_words, n_hit, item_ids) of every row of docs; item_ids sorted as strings."""
    spans = contaminated_spans(docs, items, window, k)
    hits = spans.groupBy("doc_id", "row_hash").agg(
        F.size(F.array_distinct(F.flatten(F.collect_set(F.sequence(F.col("start"), F.col("start") + F.col("length") - 1))))).cast("long").alias("n_hit"),
        F.array_sort(F.collect_set(F.col("item_id").cast("string"))).alias("item_ids"),
    )
    every = keyed(docs).select("doc_id", "row_hash", F.size(words(F.col("text"))).cast("long").alias("n_words"))
    hits = hits.withColumnsRenamed({"doc_id": "hit_id", "row_hash": "hit_hash"})
    out = every.join(hits, F.col("hit_id").eqNullSafe(F.col("doc_id")) & (F.col("hit_hash") == F.col("row_hash")), "left").drop("hit_id", "hit_hash")
    return out.withColumns({"n_hit": F.coalesce("n_hit", F.lit(0).cast("long")), "item_ids": F.coalesce("item_ids", F.array().cast("array<string>"))})
