"""Document fingerprints as Merkle trees: pieces, paragraphs, sections, root. DataFrame functions only.

A paragraph is a line with its break; its leaves are pieces of up to eight words, blanks included, so the
leaves in order spell the text. Every node is a hash of 128 bits: a leaf of its piece, a paragraph of its
leaves, a section of eight paragraphs, the root of all sections. Equal roots mean equal texts, by the tree
alone; two texts that differ are told apart by descending from the root into the sections, and from those into
the paragraphs, that the other text does not have. A fingerprint prints as ``root|leaves,leaves,...``, a group
for each paragraph, with the first eight hex digits of each leaf; likeness compares these.

Edge cases: a null text counts as empty and has one fixed fingerprint; rows that share an id are ordered by
their text's hash; rows with a null id come before the others, and the last document is followed by the first
one with an id; an only document is its own next one; ids may be any bigint; other columns are ignored; an
empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tally.llm.common import entries_upto, has_entry, let

PIECE = r"[^\S\n]*+(?:\S++[^\S\n]*+){1,8}\n?|[^\S\n]++\n?|\n"
SECTION = 8
#: Most ranges of ids that the table is dealt into (besides one for each shuffle partition).
RANGES = 16_384


def tree(text: Column) -> Column:
    """array of paragraphs, each the array of its leaves."""
    lines = F.split(F.coalesce(text, F.lit("")), r"(?<=\n)")
    lines = F.filter(lines, lambda p: p != "")
    return F.transform(lines, lambda p: F.transform(F.regexp_extract_all(p, F.lit(PIECE), F.lit(0)), lambda x: F.md5(x)))


def paragraphs(t: Column) -> Column:
    return F.transform(t, lambda p: F.md5(F.concat(F.lit("p"), F.array_join(p, ""))))


def sections(p: Column) -> Column:
    """Nodes over SECTION paragraph nodes each."""
    n = F.ceil(F.size(p) / F.lit(SECTION)).cast("int")
    node = lambda i: F.md5(F.concat(F.lit("s"), F.array_join(F.slice(p, i * SECTION + 1, F.lit(SECTION)), "")))
    return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), node)).otherwise(F.array().cast("array<string>"))


def root(s: Column) -> Column:
    return F.md5(F.concat(F.lit("r"), F.array_join(s, "")))


def with_tree(docs: DataFrame, text: str, prefix: str = "") -> DataFrame:
    """docs with <prefix>t (tree), p, s (nodes), r (root) and l (distinct short leaves) of a text column, one step a column."""
    c = lambda x: F.col(prefix + x)
    docs = docs.withColumn(prefix + "t", tree(F.col(text)))
    docs = docs.withColumns({prefix + "p": paragraphs(c("t")), prefix + "l": F.array_distinct(F.transform(F.flatten(c("t")), lambda x: F.substring(x, 1, 8)))})
    docs = docs.withColumn(prefix + "s", sections(c("p")))
    return docs.withColumn(prefix + "r", root(c("s")))


def printed(t: Column, r: Column) -> Column:
    return F.concat_ws("|", r, F.array_join(F.transform(t, lambda p: F.array_join(F.transform(p, lambda x: F.substring(x, 1, 8)), "")), ","))


def likeness(a: Column, b: Column, ra: Column, rb: Column) -> Column:
    """1 for equal roots; else the share of distinct leaves in common (twice those over both counts), below 1."""
    total = F.size(a) + F.size(b)
    dice = F.when(total > 0, F.lit(2.0) * F.size(F.array_intersect(a, b)) / total).otherwise(F.lit(0.0))
    return F.when(ra == rb, F.lit(1.0)).otherwise(F.least(dice, F.lit(0.999999)))


def differing(a: dict[str, Column], b: dict[str, Column]) -> Column:
    """0-based paragraphs of a that b does not have; a and b hold p, s (nodes) and r (root).

    Equal roots end the search; a section that b has is not entered.
    """
    def of(held):
        new = lambda i: ~has_entry(held["s"], F.get(a["s"], F.floor(i / SECTION).cast("int"))) & ~has_entry(held["p"], F.get(a["p"], i))
        return F.filter(F.sequence(F.lit(0), F.size(a["p"]) - 1), new)

    found = let(F.struct(*(F.array_sort(F.array_distinct(b[x])).alias(x) for x in "ps")), of)
    return F.when((a["r"] != b["r"]) & (F.size(a["p"]) > 0), found).otherwise(F.array().cast("array<int>"))


def ranged(docs: DataFrame, each: int = 128) -> DataFrame:
    """docs(doc_id, ...) dealt into ranges ``b`` of about ``each`` ids, of more where RANGES of them do not do.

    The ranges are cut from sorted ids, so outlying or crowded ids change nothing. The first row of a range is
    also sent to the range before as a ``ghost`` that follows its rows: one exchange of whole rows is enough to
    see each row's next one, and no task sees the whole table.
    """
    ids = docs.select("doc_id").filter("doc_id IS NOT NULL")
    each = max(each, math.ceil(ids.count() / RANGES))
    at = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
    firsts = ids.repartitionByRange("doc_id").sortWithinPartitions("doc_id").withColumn("at", at).filter(F.col("at") % each == 0)
    edges = sorted(r.doc_id for r in firsts.select("doc_id").distinct().collect())
    cut = F.split(F.lit(",".join(map(str, edges))), ",").cast("array<bigint>")
    b = F.coalesce(entries_upto(cut, F.col("doc_id"), len(edges)) - 1, F.lit(0)) if edges else F.lit(0)
    rows = docs.withColumn("b", b)
    ghost = F.when(F.col("doc_id") == F.get(cut, F.col("b")), F.struct(F.pmod(F.col("b") - 1, F.lit(len(edges))).alias("b"), F.lit(True).alias("ghost"))) if edges else F.lit(None)
    rows = rows.withColumn("at", F.explode(F.array_compact(F.array(F.struct("b", F.lit(False).alias("ghost")), ghost))))
    return rows.drop("b").select("*", "at.b", "at.ghost").drop("at").repartition("b")


def fingerprint_pairs(docs: DataFrame) -> DataFrame:
    """Fingerprints of all texts, of their edited forms, and the likeness to these and to the next document."""
    d = ranged(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")))
    order = Window.partitionBy("b").orderBy("ghost", F.col("doc_id").asc_nulls_first(), F.xxhash64("text"))
    d = with_tree(d, "text").withColumns({f"next_{c}": F.coalesce(F.lead(c).over(order), c) for c in ("text", "l", "r")}).filter("not ghost")
    n = F.length("text")
    half = F.floor(n / 2).cast("int")
    d = d.withColumn("edited", F.concat(F.substr("text", F.lit(1), n - half), F.substr("next_text", F.lit(1), half)))
    d = with_tree(d.select("doc_id", n.cast("long").alias("n_chars"), "t", "p", "s", "l", "r", "next_l", "next_r", "edited"), "edited", "e")
    c = F.col
    new = differing({x: c(x) for x in "psr"}, {x: c("e" + x) for x in "psr"})
    return d.select(
        "doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), printed(c("t"), c("r")).alias("fingerprint"), printed(c("et"), c("er")).alias("edited_fingerprint"),
        likeness(c("l"), c("el"), c("r"), c("er")).alias("near_edited"), likeness(c("l"), c("next_l"), c("r"), c("next_r")).alias("near_next"), F.size(new).cast("long").alias("n_edited_paragraphs"),
    )
