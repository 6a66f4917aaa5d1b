"""Set-similarity self-join on word n-grams by T-occurrence search over inverted lists.

Documents with equal n-gram sets form one class, of which the smallest id stands for the rest. Two sets
with Jaccard similarity of t or more must overlap in T = ceil(t/(1+t) (|x|+|y|)) grams, so they meet in at
least one inverted list of their first |x| - ceil(t|x|) + 1 grams under any fixed order of grams. The order
puts frequent grams last. Lists of up to ``short`` entries are merged: documents that meet there become
candidates unless length, position or bitmap bounds exclude T common grams, and the rest of the lists is
settled by binary probes of the sorted sets. Documents that meet in longer lists form blocks, each searched
with DivideSkip: a merge of the short lists of a block (by one sort, in place of a heap), binary probes in
its long ones. Only links that join two components are searched for there, so a large group of near copies
gives a tree of links and not all pairs.

Nothing depends on how frequent grams are found: a bounded table of them only moves work. Grams and sets are
compared by hashes of 64 and 128 bits; two that differ count as equal with a chance of 2^-64 and 2^-128.

Edge cases: a null or empty text has an empty set and no links; ids may repeat (each row gets its class);
rows that share an id are one node with the sets of all of them; a null id keeps a null class; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tally.llm.common import WordHasher, components, rolled, steps, stored, width

#: Entries of the table of frequent grams that executors hold at most (12 bytes each).
FREQUENT_CAP = 1_000_000
POSTING = np.dtype([("gram", "<u8"), ("doc", "<i8"), ("n", "<u4"), ("pos", "<u4")])
COUNTED = np.dtype([("gram", "<u8"), ("c", "<u4")])
STAR = np.dtype([("a", "<i8"), ("b", "<i8")])
#: Place of a posting that stands for many: its list is a long one.
MANY = 0xFFFFFFFF


def gram_sets(texts: list[bytes | None], hasher: WordHasher, k: int) -> list[np.ndarray]:
    """Sorted distinct k-gram hashes of each text; a shorter text is one gram, an empty one none."""
    words, at = hasher.words([t or b"" for t in texts])
    grams = rolled(words, k)
    out = []
    for i in range(len(texts)):
        a, b = at[i], at[i + 1]
        if b - a >= k:
            out.append(np.unique(grams[a : b - k + 1]))
        elif b > a:
            out.append(rolled(words[a:b], int(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def prefix_len(n: int, num: int, den: int) -> int:
    return n - -(-num * n // den) + 1


def required(x, y, num: int, den: int):
    """Least overlap of sets of sizes x and y: den*o >= num*(x+y-o)."""
    return -(-num * (x + y) // (den + num))


def bitmap(s: np.ndarray) -> bytes:
    """Presence bits of a set in 64 or more cells, about one a gram."""
    bits = 64
    while bits < len(s) and bits < 1 << 16:
        bits *= 2
    cells = np.zeros(bits, np.uint8)
    cells[(s >> np.uint64(20)) & np.uint64(bits - 1)] = 1
    return np.packbits(cells).tobytes()


def may_overlap(bx: bytes, by: bytes, nx: int, ny: int, num: int, den: int) -> bool:
    """False only if the bitmaps prove that the sets differ in too many grams."""
    x, y = np.frombuffer(bx, np.uint8), np.frombuffer(by, np.uint8)
    m = min(len(x), len(y))
    x, y = (np.bitwise_or.reduce(v.reshape(-1, m), axis=0) for v in (x, y))
    return int(np.bitwise_count(x ^ y).sum()) <= nx + ny - 2 * required(nx, ny, num, den)


def overlap(x: np.ndarray, y: np.ndarray) -> int:
    """Common entries of sorted arrays, by binary probes of the longer one."""
    if len(x) > len(y):
        x, y = y, x
    if not len(x):
        return 0
    at = np.searchsorted(y, x)
    at[at == len(y)] = 0
    return int((y[at] == x).sum())


def divide_skip(sets: list[np.ndarray], ask: np.ndarray, partner: np.ndarray, label: np.ndarray, num: int, den: int, share: float = 0.6):
    """A spanning forest of the links (i, j) between positions with ask[i] and partner[j], by T-occurrence search.

    Positions with equal labels are joined already, and so are the ends of each link that is yielded; no link is
    searched between joined positions, so at most len(sets) - 1 come out, however many there are.

    Lists hold documents in order of set size, so a query's partners are one range of each list. The L longest
    lists (``share`` of T) are set aside; the others are merged into counts; documents with at least T - L
    occurrences survive, and each long list is probed by binary search for those that can still make it.
    """
    n = np.array([len(s) for s in sets], np.int64)
    order = np.argsort(n, kind="stable")
    size = n[order]
    rank = np.repeat(np.arange(len(order)), size)
    grams = np.concatenate([sets[i] for i in order]) if len(order) else np.zeros(0, np.uint64)
    by = np.argsort(grams, kind="stable")
    grams, rank = grams[by], rank[by]
    asks, takes = np.asarray(ask, bool)[order], np.asarray(partner, bool)[order]
    joined = np.unique(np.asarray(label), return_inverse=True)[1][order]
    for r in np.flatnonzero(asks & (size > 0)):
        own = sets[order[r]]
        first = np.searchsorted(size, -(-num * size[r] // den), "left")
        last = np.searchsorted(size, den * size[r] // num, "right")
        # two positions that both ask and may be found meet once, at the smaller one
        open_ = takes[first:last] & (joined[first:last] != joined[r]) & ~(asks[first:last] & takes[r] & (np.arange(first, last) < r))
        if not open_.any():
            continue
        lo, hi = np.searchsorted(grams, own, "left"), np.searchsorted(grams, own, "right")
        width_ = hi - lo
        aside = int(share * required(size[r], size[first], num, den))
        longest = np.argsort(-width_, kind="stable")
        long, short = longest[:aside], longest[aside:]
        # positions of all entries of the short lists, side by side
        w = width_[short]
        at = np.arange(w.sum()) + np.repeat(lo[short] - np.concatenate(([0], np.cumsum(w)[:-1])), w)
        hit = rank[at]
        have = np.bincount(hit[(hit >= first) & (hit < last)] - first, minlength=last - first)
        must = required(size[r], size[first:last], num, den)
        found = np.arange(first, last)
        live = (have >= must - aside) & open_
        found, have, must = found[live], have[live], must[live]
        for k, g in enumerate(long):
            live = have + (aside - k) >= must
            if not live.all():
                found, have, must = found[live], have[live], must[live]
            if not len(found):
                break
            part = rank[lo[g] : hi[g]]
            p = np.minimum(np.searchsorted(part, found), len(part) - 1)
            have = have + (part[p] == found)
        for j in found[have >= must]:
            if joined[j] != joined[r]:
                yield int(order[r]), int(order[j])
                joined[joined == joined[j]] = joined[r]


def in_blocks(blocks: DataFrame, sets: DataFrame, links: DataFrame, num: int, den: int, block: int) -> DataFrame:
    """links, and those inside blocks(node, root) that the components need; sets: (doc, grams).

    A block of up to ``block`` documents is searched at once. A larger one is dealt into pieces twice, each time
    at random, so that what hangs together by many links joins up in time linear in the block. Last, what is
    outside a block's largest component is searched against all of it, piece by piece of like set sizes.
    """

    def linked(data):
        ids, column = data.column("doc").to_pylist(), lambda c: data.column(c).to_numpy(zero_copy_only=False)
        sets_ = [np.frombuffer(g, "<u8") for g in data.column("grams").to_pylist()]
        return [(ids[i], ids[j]) for i, j in divide_skip(sets_, column("ask"), column("found"), column("label"), num, den)]

    def searched(data):
        got = linked(data)
        return pa.table({"a": pa.array([min(x) for x in got], pa.int64()), "b": pa.array([max(x) for x in got], pa.int64())})

    def starred(data):
        """The same for unlabelled documents, as links of each to the least one that it is joined with."""
        to: dict[int, int] = {}
        for i, j in linked(data):
            i, j = to.get(i, i), to.get(j, j)
            low, high = min(i, j), max(i, j)
            to.update({k: low for k in [k for k, v in to.items() if v == high] + [high]})
        return pa.table({"a": pa.array(to.values(), pa.int64()), "b": pa.array(to, pa.int64())})

    def in_pieces(members: DataFrame, seed: int, f) -> DataFrame:
        own = F.pmod(F.xxhash64("doc", F.lit(seed)), F.col("parts")).alias("own")
        part = members.join(sets, "doc").select("root", own, "doc", "label", F.lit(True).alias("ask"), F.lit(True).alias("found"), "grams")
        return part.groupBy("root", "own").applyInArrow(lambda t: f(t), "a long, b long")

    def labelled(members: DataFrame, at: DataFrame) -> DataFrame:
        return members.drop("label").join(at, "doc", "left").withColumn("label", F.coalesce("to", "doc")).drop("to")

    size = blocks.groupBy("root").agg(F.ceil(F.count("*") / block).cast("int").alias("parts"))
    members = stored(blocks.join(size, "root").select("root", F.col("node").alias("doc"), F.col("node").alias("label"), "parts"), "jaccard-blocks")
    stars = stored(in_pieces(members, 0, starred), "jaccard-links")
    links = links.union(stars)
    large = members.filter("parts > 1")
    if large.isEmpty():
        return links
    # a document has one piece, so its star has its label
    large = labelled(large, stars.select(F.col("b").alias("doc"), F.col("a").alias("to")))
    more = stored(in_pieces(large, 1, searched), "jaccard-links")
    links = links.union(more)
    at = components(more.union(large.filter("label <> doc").select("label", "doc")), "jaccard-labels")
    large = labelled(large, at.select(F.col("node").alias("doc"), F.col("root").alias("to")))
    top = large.groupBy("root", "label").count().groupBy("root").agg(F.max_by("label", F.struct("count", "label")).alias("top"))
    large = large.join(top, "root").withColumn("ask", F.col("label") != F.col("top"))
    step = math.log(den / num) * 1.0001  # linked sets are at most one class of sizes apart
    large = stored(large.join(sets, "doc").select("root", "doc", "label", "ask", F.floor(F.log(F.octet_length("grams") / 8) / step).cast("int").alias("c"), "grams"), "jaccard-large")
    pieces = large.groupBy("root", "c").agg(F.ceil(F.sum(F.col("ask").cast("int")) / block).cast("int").alias("p"), F.ceil(F.count("*") / block).cast("int").alias("q"))
    of = pieces.filter("p > 0").select("root", "c", "p", F.explode(F.array(F.col("c") - 1, "c", F.col("c") + 1)).alias("d"))
    grid = of.join(pieces.select("root", F.col("c").alias("d"), "q"), ["root", "d"])
    every = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    asks = large.filter("ask").join(grid, ["root", "c"]).select("root", "c", "d", F.pmod(F.xxhash64("doc"), F.col("p")).cast("int").alias("p"), every(F.col("q")).alias("q"), "doc", "label", "ask", F.lit(False).alias("found"), "grams")
    may = large.withColumnRenamed("c", "d").join(grid, ["root", "d"]).select("root", "c", "d", every(F.col("p")).alias("p"), F.pmod(F.xxhash64("doc"), F.col("q")).cast("int").alias("q"), "doc", "label", F.lit(False).alias("ask"), F.lit(True).alias("found"), "grams")
    return links.union(asks.union(may).groupBy("root", "c", "d", "p", "q").applyInArrow(lambda t: searched(t), "a long, b long"))


def jaccard_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 4, num: int = 85, den: int = 100, short: int = 48, frequent: int = 32, block: int = 1024) -> DataFrame:
    """(id, n_shingles, rep_id, component_id) of every row; rep_id has an equal set.

    Texts are read three times and never shuffled; sets travel only for surviving candidates.
    """
    spark = docs.sparkSession
    buckets = width(spark)
    rows = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text"))

    def packed(arrays: list[np.ndarray], key: str | None, other: bool = False):
        """A row for each bucket; a bucket b of the other kind of data is numbered -1 - b."""
        if not arrays:
            return
        a = np.concatenate(arrays)
        which = ((a[key] if key else a) >> np.uint64(40)) % np.uint64(buckets)
        by = np.argsort(which, kind="stable")
        a, which = a[by], which[by]
        cut = np.searchsorted(which, np.arange(buckets + 1))
        full = np.flatnonzero(np.diff(cut))
        yield pa.RecordBatch.from_pydict({"bucket": pa.array(-1 - full if other else full, pa.int32()), "data": pa.array([a[cut[b] : cut[b + 1]].tobytes() for b in full], pa.binary())})

    def heads(batches):
        hasher, kept, size = WordHasher(), [], 0
        for _, texts in steps(batches):
            for s in gram_sets(texts, hasher, k):
                kept.append(s[: 2 * prefix_len(len(s), num, den)])
                size += len(kept[-1])
            if size > 500_000:
                yield from summed(kept)
                kept, size = [], 0
        yield from summed(kept)

    def summed(kept):
        """Grams that came up to twice as they are, the others once with their count."""
        if kept:
            gram, c = np.unique(np.concatenate(kept), return_counts=True)
            yield from packed([np.repeat(gram[c < 3], c[c < 3])], None)
            many = np.zeros((c >= 3).sum(), COUNTED)
            many["gram"], many["c"] = gram[c >= 3], c[c >= 3]
            if len(many):
                yield from packed([many], "gram", True)

    def counted(table):
        each = list(zip(table.column("bucket").to_pylist(), table.column("data").to_pylist(), strict=True))
        one = [np.frombuffer(x, "<u8") for b, x in each if b >= 0]
        many = np.concatenate([np.frombuffer(x, COUNTED) for b, x in each if b < 0] or [np.zeros(0, COUNTED)])
        gram, at = np.unique(np.concatenate([*one, many["gram"]]), return_inverse=True)
        c = np.bincount(at, np.concatenate([np.ones(sum(map(len, one))), many["c"]]), len(gram)).astype(np.int64)
        keep = c >= frequent
        return pa.table({"gram": pa.array(gram[keep].view(np.int64), pa.int64()), "c": pa.array(c[keep], pa.int64())})

    most = rows.select("doc", "text").mapInArrow(heads, "bucket int, data binary").groupBy(F.greatest("bucket", -1 - F.col("bucket"))).applyInArrow(lambda t: counted(t), "gram long, c long").orderBy(F.desc("c"), "gram").limit(FREQUENT_CAP).toArrow()
    grams = most.column("gram").to_numpy().view(np.uint64)
    by = np.argsort(grams)
    table = spark.sparkContext.broadcast((grams[by], most.column("c").to_numpy()[by]))

    def signatures(batches):
        hasher = WordHasher()
        hot, weight = table.value
        for ids, texts in steps(batches):
            out = {"doc": [], "n": [], "digest": [], "head": [], "bits": []}
            for i, s in zip(ids, gram_sets(texts, hasher, k), strict=True):
                out["doc"].append(i)
                out["n"].append(len(s))
                out["digest"].append(hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None)
                if len(hot) and len(s):
                    at = np.minimum(np.searchsorted(hot, s), len(hot) - 1)
                    s2 = s[np.lexsort((s, np.where(hot[at] == s, weight[at], 0)))]
                else:
                    s2 = s
                out["head"].append(s2[: prefix_len(len(s), num, den)].tobytes() if len(s) else b"")
                out["bits"].append(bitmap(s))
            yield pa.RecordBatch.from_arrays([pa.array(out["doc"], pa.int64()), pa.array(out["n"], pa.int64()), pa.array(out["digest"], pa.binary()), pa.array(out["head"], pa.binary()), pa.array(out["bits"], pa.binary())], names=list(out))

    signed = stored(rows.mapInArrow(signatures, "doc long, n long, digest binary, head binary, bits binary"), "jaccard-signed")
    reps = stored(signed.filter("digest is not null and doc is not null").groupBy("digest").agg(F.min(F.struct("doc", "n", "head", "bits")).alias("r")).select("digest", "r.*"), "jaccard-reps")

    def postings(batches):
        kept, size = [], 0
        for batch in batches:
            for d, n, h in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                g = np.frombuffer(h, "<u8")
                p = np.empty(len(g), POSTING)
                p["gram"], p["doc"], p["n"], p["pos"] = g, d, n, np.arange(len(g))
                kept.append(p)
                size += len(g)
            if size > 250_000:
                yield from gathered(kept)
                kept, size = [], 0
        yield from gathered(kept)

    def gathered(kept):
        """What a task has seen of a long list leaves it as links to one document, which alone stays in the list."""
        if not kept:
            return
        a = np.concatenate(kept)
        a = a[np.lexsort((a["doc"], a["gram"]))]
        start = np.flatnonzero(np.concatenate((np.ones(min(len(a), 1), bool), a["gram"][1:] != a["gram"][:-1])))
        size = np.diff(np.append(start, len(a)))
        long, first = np.repeat(size > short, size), np.repeat(start, size)
        rest = long & (first != np.arange(len(a)))
        star = np.zeros(rest.sum(), STAR)
        star["a"], star["b"] = a["doc"][first[rest]], a["doc"][rest]
        a["pos"][long] = MANY
        yield from packed([a[~rest]], "gram")
        if len(star):
            star = np.unique(star)
            star = star[star["a"] != star["b"]]
            cut = np.array_split(star, max(1, len(star) // 20_000))
            yield pa.RecordBatch.from_pydict({"bucket": pa.array([-1 - int(x["b"][0] % buckets) for x in cut if len(x)], pa.int32()), "data": pa.array([x.tobytes() for x in cut if len(x)], pa.binary())})

    def met(data):
        lists, stars = [], []
        for b, x in zip(data.column("bucket").to_pylist(), data.column("data").to_pylist(), strict=True):
            (lists if b >= 0 else stars).append(np.frombuffer(x, POSTING if b >= 0 else STAR))
        a = np.concatenate(lists) if lists else np.zeros(0, POSTING)
        a = a[np.lexsort((a["doc"], a["n"], a["gram"]))]
        start = np.flatnonzero(np.concatenate((np.ones(min(len(a), 1), bool), a["gram"][1:] != a["gram"][:-1])))
        size = np.diff(np.append(start, len(a)))
        each = np.repeat(size, size)
        first = np.repeat(start, size)
        if len(a):
            each[np.repeat(np.maximum.reduceat(a["pos"] == MANY, start), size)] = short + 1
        found = []
        b = a[(each > 1) & (each <= short)]
        for step in range(1, short):
            x, y = b[:-step], b[step:]
            if not len(x):
                break
            nx, ny = x["n"].astype(np.int64), y["n"].astype(np.int64)
            rest = 1 + np.minimum(nx - x["pos"], ny - y["pos"]) - 1
            ok = (x["gram"] == y["gram"]) & (den * nx >= num * ny) & (rest >= required(nx, ny, num, den))
            if ok.any():
                found.append(np.stack([np.minimum(x["doc"], y["doc"])[ok], np.maximum(x["doc"], y["doc"])[ok]], 1))
        pairs = np.unique(np.concatenate(found), axis=0) if found else np.zeros((0, 2), np.int64)
        far = np.flatnonzero((each > short) & (first != np.arange(len(a))))
        star = np.stack([a["doc"][first[far]], a["doc"][far]], 1)
        star = np.unique(np.concatenate([star, *(np.stack([x["a"], x["b"]], 1) for x in stars)]), axis=0)
        return pa.table({"a": pa.array(np.concatenate([pairs[:, 0], star[:, 0]]), pa.int64()), "b": pa.array(np.concatenate([pairs[:, 1], star[:, 1]]), pa.int64()), "long": pa.array(np.arange(len(pairs) + len(star)) >= len(pairs))})

    meet = stored(reps.select("doc", "n", "head").mapInArrow(postings, "bucket int, data binary").groupBy(F.greatest("bucket", -1 - F.col("bucket"))).applyInArrow(lambda t: met(t), "a long, b long, long boolean").distinct(), "jaccard-meet")

    def proven(batches):
        for batch in batches:
            ok = [may_overlap(*x, num, den) for x in zip(*(batch.column(i).to_pylist() for i in range(2, 6)), strict=True)]
            yield pa.RecordBatch.from_arrays([c.filter(pa.array(ok, pa.bool_())) for c in batch.columns[:2]], names=["a", "b"])

    bits = reps.select("doc", "n", "bits")
    cand = meet.filter("not long").select("a", "b")
    cand = cand.join(bits.select(F.col("doc").alias("a"), F.col("n").alias("na"), F.col("bits").alias("ba")), "a").join(bits.select(F.col("doc").alias("b"), F.col("n").alias("nb"), F.col("bits").alias("bb")), "b")
    cand = stored(cand.select("a", "b", "ba", "bb", "na", "nb").mapInArrow(proven, "a long, b long"), "jaccard-candidates")
    stars = meet.filter("long").select("a", "b")
    blocks = stored(components(stars, "jaccard-blocks"), "jaccard-blocks") if not stars.isEmpty() else None

    need = cand.select(F.col("a").alias("doc")).union(cand.select("b"))
    if blocks is not None:
        need = need.union(blocks.select("node"))
    cells = 1 << 23  # a fixed bitmap of wanted ids; what it lets through in excess falls out of the joins

    def marked(batches):
        seen = np.zeros(cells, bool)
        for batch in batches:
            seen[(batch.column(0).to_numpy().astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(41)] = True
        yield pa.RecordBatch.from_pydict({"cell": pa.array(np.flatnonzero(seen), pa.int32())})

    on = np.zeros(cells, bool)
    on[need.mapInArrow(marked, "cell int").distinct().toArrow().column("cell").to_numpy()] = True
    wanted = spark.sparkContext.broadcast(np.packbits(on))

    def sets_of(batches):
        hasher = WordHasher()
        live = np.unpackbits(wanted.value).astype(bool)
        for ids, texts in steps(batches):
            at = [i for i, d in enumerate(ids) if d is not None and live[(d * 0x9E3779B97F4A7C15 % (1 << 64)) >> 41]]
            if at:
                found = gram_sets([texts[i] for i in at], hasher, k)
                yield pa.RecordBatch.from_arrays([pa.array([ids[i] for i in at], pa.int64()), pa.array([s.tobytes() for s in found], pa.binary())], names=["doc", "grams"])

    sets = stored(rows.mapInArrow(sets_of, "doc long, grams binary").join(need.distinct(), "doc", "left_semi"), "jaccard-sets")

    def verified(batches):
        for batch in batches:
            a, b, x, y = (c.to_pylist() for c in batch.columns)
            ok = []
            for p, q in zip(x, y, strict=True):
                p, q = np.frombuffer(p, "<u8"), np.frombuffer(q, "<u8")
                ok.append(overlap(p, q) >= required(len(p), len(q), num, den))
            keep = pa.array(ok, pa.bool_())
            yield pa.RecordBatch.from_arrays([c.filter(keep) for c in batch.columns[:2]], names=["a", "b"])

    pair = cand.join(sets.select(F.col("doc").alias("a"), F.col("grams").alias("x")), "a").join(sets.select(F.col("doc").alias("b"), F.col("grams").alias("y")), "b")
    links = pair.select("a", "b", "x", "y").mapInArrow(verified, "a long, b long")
    if blocks is not None:
        links = in_blocks(blocks, sets, links, num, den, block)
    # stored first: one Python worker a task at a time
    found = components(stored(links, "jaccard-links"), "jaccard-links")
    classes = reps.select("digest", F.col("doc").alias("rep_id")).join(found, F.col("rep_id") == F.col("node"), "left").select("digest", "rep_id", F.coalesce("root", "rep_id").alias("component_id"))
    out = signed.join(classes, "digest", "left")
    return out.select(F.col("doc").alias(id_col), F.col("n").alias("n_shingles"), F.coalesce("rep_id", "doc").alias("rep_id"), F.coalesce("component_id", "doc").alias("component_id"))
