"""The ten corpus operators against brute force, with the odd inputs that each must bear."""

import collections
import hashlib
import itertools
import random
import re
import zlib

import pytest
from pyspark.sql import functions as F

from tally.llm import chat, common, decontaminate, jaccard_join, line_dedup, merkle, mixing, pii, quality, toxicity, warc

FOLD = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
DOCS = "doc_id long, text string"


def texts(seed=1, n=60):
    rng = random.Random(seed)
    vocab = ["".join(rng.choices("abcdeé", k=rng.randint(1, 6))) for _ in range(60)]
    base = [" ".join(rng.choices(vocab, k=rng.randint(1, 120))) for _ in range(n // 3)]
    out = list(base)
    for b in base:
        w = b.split()
        w[rng.randrange(len(w))] = "changed"
        out.append(" ".join(w))
        out.append(b.upper() if rng.random() < 0.5 else b + "\n" + rng.choice(base))
    return out + [None, "", " \t\n", "a", "x " * 20_000, base[0], base[0]]


def frame(spark, rows):
    return spark.createDataFrame(list(enumerate(rows)), DOCS)


@pytest.mark.parametrize("short", [48, 2])
def test_jaccard_join(spark, short):
    rows = texts()
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_classes(frame(spark, rows), short=short, frequent=3, block=8).collect()}
    sets = []
    for t in rows:
        w = (t or "").translate(FOLD).split()
        sets.append({tuple(w[i : i + 4]) for i in range(max(1, len(w) - 3))} if w else set())
    root = list(range(len(rows)))

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, j in itertools.combinations(range(len(rows)), 2):
        if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 85 * len(sets[i] | sets[j]):
            a, b = top(i), top(j)
            root[max(a, b)] = min(a, b)
    assert got == {i: (len(s), top(i)) for i, s in enumerate(sets)}


def test_jaccard_join_on_nothing(spark):
    assert jaccard_join.jaccard_classes(spark.createDataFrame([], DOCS)).collect() == []
    odd = spark.createDataFrame([(None, "a b c d e"), (5, None), (6, "a b c d e"), (6, "a b c d e")], DOCS)
    got = jaccard_join.jaccard_classes(odd).collect()
    assert sorted((r.doc_id, r.component_id) for r in got if r.doc_id is not None) == [(5, 5), (6, 6), (6, 6)] and len(got) == 4


def test_components(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(0, 40)] + [(100, 101), (103, 101)], "a long, b long")
    got = {r.node: r.root for r in common.components(e).collect()}
    assert got == {**{i: 0 for i in range(41)}, 100: 100, 101: 100, 103: 100}


def test_warc_round_trip(spark):
    rows = [(1, "http://www.A.com/x?q=1#f", "same"), (2, "https://b.org:8080/", "same"), (3, None, None), (4, "http://a.com/y", ""), (5, "u\r\nx", "ünï\r\n\r\nWARC/1.1\r\n"), (6, "http://a.com/x", "only")]
    got = {r.page_id: r for r in warc.archive_round_trip(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert len(got) == 6 and [got[i].record_type for i in range(1, 7)] == ["revisit", "response", "revisit", "response", "response", "response"]
    assert (got[1].refers_to, got[3].refers_to, got[6].refers_to) == (2, 4, None)
    for i, _, body in rows:
        assert got[i].payload_bytes == len((body or "").encode()) and got[i].payload_digest == warc.base32_sha1((body or "").encode())
    assert warc.surt("http://www.A.com/x?q=1#f") == "com,a)/x?q=1" and warc.surt("https://b.org:8080/") == "org,b:8080)/"
    big = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("html", F.lit("zz"))
    assert warc.archive_round_trip(big, min_bytes=3).filter("record_type = 'revisit'").isEmpty()
    assert warc.archive_round_trip(spark.createDataFrame([], "page_id long, url string, html string")).isEmpty()


@pytest.mark.parametrize("cells", [1 << 16, 1 << 20])
def test_line_dedup(spark, cells):
    rows = ["Shared line here\nown one 123456", "  shared LINE here \nshort\nshort", None, "", "shared line here\nshared line here\nx", "twice in one doc\ntwice in one doc", "short", "é" * 10 + "\nq", "\x0b" + "é" * 10]
    docs = frame(spark, rows).withColumn("doc", F.lit(1))
    got = {r.doc_id: r for r in line_dedup.dedup_lines(docs, cells=cells).collect()}
    key = lambda x: x.strip(" \t\n\x0b\x0c\r").translate(FOLD)
    holders = collections.defaultdict(set)
    for i, t in enumerate(rows):
        for x in (t or "").split("\n"):
            holders[key(x)].add(i)
    for i, t in enumerate(rows):
        lines = (t or "").split("\n")
        stay = [x for x in lines if len(key(x)) < 10 or len(holders[key(x)]) < 2 or min(holders[key(x)]) == i]
        assert (got[i].kept_text, got[i].n_lines, got[i].n_dropped) == ("\n".join(stay), len(lines), len(lines) - len(stay))
    assert line_dedup.dedup_lines(spark.createDataFrame([], DOCS)).isEmpty()


def test_maximal_segments_against_all_subsequences():
    import numpy as np

    rng = random.Random(3)
    for _ in range(300):
        s = [rng.choice([-2, -1, -1, 1, 2, 3]) for _ in range(rng.randint(0, 12))]
        got = toxicity.maximal_segments(np.array(s, float))

        def split(lo, hi):
            # the best segment, shortest first, then what is left of it on both sides
            best = max(((sum(s[i : j + 1]), -(j - i), -i, i, j) for i in range(lo, hi) for j in range(i, hi)), default=(0,))
            if best[0] <= 0:
                return []
            i, j = best[3:]
            return [*split(lo, i), (i, j, best[0]), *split(j + 1, hi)]

        assert sum(x[2] for x in got) == sum(x[2] for x in split(0, len(s))) and all(a[1] < b[0] for a, b in zip(got, got[1:]))


def test_toxicity_learns_and_bears_odd_rows(spark):
    rng = random.Random(5)
    words = ["".join(rng.choices("abcdefg", k=4)) for _ in range(80)]
    rows = []
    for i in range(300):
        w = rng.choices(words, k=60)
        if i % 5 == 0:
            for _ in range(4):
                w[rng.randrange(60)] = rng.choice(["vile", "scum", "vilest"])
        rows.append((i, " ".join(w)))
    docs = spark.createDataFrame(rows + [(1000, None), (1001, ""), (None, "x")], DOCS)
    labels = spark.createDataFrame([(i, int(i % 5 == 0)) for i in range(300) if i % 4] + [(None, 1), (5, None)], "doc_id long, toxic int")
    out = {r.doc_id: r for r in toxicity.score_toxicity(docs, toxicity.fit(docs, labels)).collect()}
    assert sum((out[i].toxic_score >= 0.3) == (i % 5 == 0) for i in range(0, 300, 4)) >= 72
    assert 0 <= out[1000].toxic_score < 0.3 and out[1001].toxic_score == out[1000].toxic_score and len(out[0].toxic_passages) > 0
    none = toxicity.fit(docs, labels.filter("toxic = 0"))
    assert toxicity.score_toxicity(docs, none).agg(F.max("toxic_score")).first()[0] == 0.0


def test_chat(spark):
    odd = "a<|b\\<\\|c<|im_end|>\n<\\n>\\"
    rows = [(1, 0, "system", "s"), (1, 1, "user", odd), (1, 2, "assistant", odd), (2, 0, "assistant", None), (2, 1, "ro\nle", "x"), (None, 1, "user", "z"), (3, None, None, None), (3, 1, "user", "t"), (3, 1, "user", "t")]
    out = chat.read_back(chat.format_chats(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("t", F.lit(1))))
    got = {r.conv_id: r for r in out.collect()}
    assert [(t.role, t.text) for t in got[1].turns] == [("system", "s"), ("user", odd), ("assistant", odd)] and got[1].loss_text == odd
    assert got[1].first_bad_turn is None and got[1].complete and got[2].first_bad_turn == 0 and not got[2].complete
    assert [(t.role, t.text) for t in got[2].turns] == [("assistant", ""), ("ro\nle", "x")] and len(got[3].turns) == 3
    assert got[1].formatted.count("<|im_start|>") == 3 and "".join(s.text for s in got[1].segments) == got[1].formatted


def test_quality(spark):
    good = "The quick brown foxes walked along the river and then they went home to sleep. " * 3
    rows = [good + str(i) for i in range(60)] + ["BUY NOW!!! $$$ ### " * 10] * 20 + ["ha ha ha ha ha ha ha ha ha ha ha ha ha ha ha ha ha ha ha ha"] * 20 + [None, ""]
    out = {r.doc_id: r for r in quality.score_quality(frame(spark, rows)).collect()}
    assert len(out) == len(rows) and min(out[i].quality_score for i in range(60)) > 0.5 > max(out[i].quality_score for i in range(60, 80))
    assert quality.score_quality(spark.createDataFrame([], DOCS)).isEmpty()


def test_mixing(spark):
    rows = [(i, "big", "w " * 10) for i in range(900)] + [(1000 + i, "small", "w " * 10) for i in range(30)] + [(2000, None, "w w"), (2001, "none", None), (2002, "small", "w " * 10)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string")
    out = mixing.mix(docs, max_repeats=3.0).toPandas()
    used = out[out.source == "small"].groupby("doc_id").size()
    assert used.max() <= 3 and len(used) == 31 and not (out.source == "none").any()
    tokens = out.source.map({"big": 10, "small": 10}).fillna(2).sum()
    assert abs(tokens - 9312) <= 60
    w = out.groupby("source", dropna=False).weight.first()
    assert w["big"] < 900 / 931 and mixing.mix(spark.createDataFrame([], docs.schema)).isEmpty()
    assert mixing.mix(docs, max_repeats=1.0).groupBy("doc_id").count().agg(F.max("count")).first()[0] == 1


def test_mixing_holds_its_limit(spark):
    """A budget beyond the limit is cut; repeated rows and a null id count like others; places order whole sources."""
    rows = [(i, f"s{i % 3 and 1}", "w " * (1 + i % 7)) for i in range(200)] + [(7, "s1", "w w"), (7, "s1", "w w"), (None, None, "w")]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string").withColumn("place", F.lit(1)).withColumn("block", F.lit(2))
    out = mixing.mix(docs, budget=10**9, max_repeats=2.0).toPandas()
    uses = collections.Counter(out.doc_id.map(lambda x: None if x != x else int(x)))
    assert all(uses[i] == (6 if i == 7 else 2) for i in range(200)) and len(out) == 2 * len(rows)
    assert mixing.mix(docs, entropy=0.0).count() == len(rows)
    first = out[(out.source == "s1") & (out.epoch == 0)].drop_duplicates("doc_id")
    assert first[["rank", "place"]].drop_duplicates().shape[0] == len(first)


def test_decontamination(spark):
    rng = random.Random(7)
    vocab = [f"w{i}" for i in range(40)]
    items = [" ".join(rng.choices(vocab, k=n)) for n in (30, 12, 10, 7, 3, 1)] + [None, "!!", "É bien"]
    rows = [" ".join(rng.choices(vocab, k=80)) for _ in range(20)]
    rows += [rows[0] + " " + items[0].upper() + " end", "x; " + items[1] + ", " + items[2], items[3], " ".join(items[0].split()[:9]), None, "", "é bien É bien"]
    got = {r.doc_id: r for r in decontaminate.contamination(frame(spark, rows), spark.createDataFrame(list(enumerate(items)), "item_id long, text string")).collect()}
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    for i, t in enumerate(rows):
        w, hit, ids = word.findall((t or "").translate(FOLD)), set(), set()
        for k, item in enumerate(items):
            v = word.findall((item or "").translate(FOLD))
            n = min(10, len(v))
            for a in range(len(v) - n + 1) if v else ():
                for p in range(len(w) - n + 1):
                    if w[p : p + n] == v[a : a + n]:
                        hit |= set(range(p, p + n))
                        ids.add(str(k))
        assert (got[i].n_words, got[i].n_hit, list(got[i].item_ids)) == (len(w), len(hit), sorted(ids)), i
    assert decontaminate.contamination(frame(spark, rows), spark.createDataFrame([], "item_id long, text string")).filter("n_hit > 0").isEmpty()


def test_merkle(spark):
    rows = texts(9, 30) + ["one\n\n two\n", "one\n\n two\n"]
    ids = [i * i - 50 for i in range(8, 8 + len(rows))]
    docs = spark.createDataFrame(list(zip(ids, rows, strict=True)), DOCS)
    got = {r.doc_id: r for r in merkle.fingerprint_pairs(docs).collect()}
    same = collections.defaultdict(set)
    for k, (i, t) in enumerate(zip(ids, rows, strict=True)):
        t, n = t or "", rows[(k + 1) % len(rows)] or ""
        h = len(t) // 2
        edited = t[: len(t) - h] + n[:h]
        assert (got[i].n_chars, got[i].edited_sha256) == (len(t), hashlib.sha256(edited.encode()).hexdigest())
        assert (got[i].near_edited == 1.0) == (t == edited) and (got[i].near_next == 1.0) == (t == n)
        same[t].add(got[i].fingerprint)
    assert all(len(v) == 1 for v in same.values()) and len(set().union(*same.values())) == len(same)
    lines = [f"p{i} x" for i in range(40)]
    cases = [(lines, lines[:1] + ["changed"] + lines[2:], [1]), (lines, ["put in"] + lines, []), (["put in"] + lines, lines, [0]), (lines, lines, []), ([], lines, []), (lines[:9], lines[:3], list(range(3, 9)))]
    d = spark.createDataFrame([("\n".join(a) + "\n" * bool(a), "\n".join(b) + "\n" * bool(b)) for a, b, _ in cases], "a string, b string").coalesce(1)
    d = merkle.with_tree(merkle.with_tree(d, "a", "a_"), "b", "b_")
    got = d.select(merkle.differing({x: F.col("a_" + x) for x in "psr"}, {x: F.col("b_" + x) for x in "psr"}).alias("d")).collect()
    assert [list(r.d) for r in got] == [c for *_, c in cases]
    assert merkle.fingerprint_pairs(spark.createDataFrame([], DOCS)).isEmpty()


def luhn(x):
    return sum(v - 9 * (v > 9) for v in (int(c) * (1 + j % 2) for j, c in enumerate(reversed(x)))) % 10 == 0


def test_personal_data(spark):
    rng = random.Random(11)
    bits = ["a@b.c@d.e", "x@y.z_w@q.r.s", "1.2.3.4.5.6.7.8", "256.1.1.1", "001.02.3.255", "4111 1111 1111 1111", "4111-1111-1111-1112", "12 34--56", "+1 (486) 555-3535", "+12", "+1 2  3 4 5 6 7 8 9", "é@è.fr", "password=abc123xyz", "1" * 30, "1 " * 3000, "486-555-3535 call"]
    rows = [" ".join(rng.choices(bits, k=rng.randint(1, 6))) for _ in range(80)] + [None, "", "😀 a@b.co 😀 10.0.0.1"]
    got = {r.doc_id: r for r in pii.personal_data(frame(spark, rows)).collect()}
    for i, t in enumerate(rows):
        t = t or ""
        want = {
            "email": [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)],
            "ip": [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))],
            "card": [m.span() for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 13 <= len(re.sub("[^0-9]", "", m[0])) <= 19 and luhn(re.sub("[^0-9]", "", m[0]))],
            "phone": [m.span() for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15],
        }
        for kind, spans in want.items():
            assert [(s.s, s.e) for s in got[i][f"base_{kind}"]] == spans, (kind, t[:200])
    assert pii.personal_data(spark.createDataFrame([], DOCS)).isEmpty()


def test_held_out_split_is_crc32(spark):
    from tally.llm.queries import held_out

    for r in spark.range(50).select("id", held_out("id").alias("h")).collect():
        assert r.h == (zlib.crc32(str(r.id).encode()) % 4 == 2)


def test_jaccard_join_of_words_made_of_equal_parts(spark):
    a = "a"
    while len(a) < 1024:
        a += a.translate(str.maketrans("ab", "ba"))
    got = jaccard_join.jaccard_classes(frame(spark, [a, a.translate(str.maketrans("ab", "ba")), a])).collect()
    assert {r.doc_id: r.component_id for r in got} == {0: 0, 1: 1, 2: 0}


def test_links_inside_a_large_block(spark):
    """Copies of three texts that share many lists, but link only among themselves; and some odd ones beside them."""
    rng = random.Random(17)
    shared = [f"s{i}" for i in range(12)]
    rows = []
    for group in range(3):
        base = [f"g{group}w{i}" for i in range(60)]
        for _ in range(30):
            w = base + shared
            w[rng.randrange(60)] = f"x{rng.random()}"
            rows.append(" ".join(w))
    rows += [" ".join([f"o{i}w{j}" for j in range(40)] + shared) for i in range(5)]
    rng.shuffle(rows)
    sets = []
    for t in rows:
        w = t.split()
        sets.append({tuple(w[i : i + 4]) for i in range(len(w) - 3)})
    root = list(range(len(rows)))

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, j in itertools.combinations(range(len(rows)), 2):
        if 100 * len(sets[i] & sets[j]) >= 85 * len(sets[i] | sets[j]):
            a, b = top(i), top(j)
            root[max(a, b)] = min(a, b)
    got = jaccard_join.jaccard_classes(frame(spark, rows), short=3, frequent=3, block=8).collect()
    assert {r.doc_id: r.component_id for r in got} == {i: top(i) for i in range(len(rows))}


def test_merkle_of_odd_ids(spark):
    """Outlying, extreme, repeated and missing ids: each document still meets the next one."""
    ids = [*range(0, 600), 1 << 62, (1 << 63) - 1, -(1 << 63)]
    docs = spark.createDataFrame([(i, f"text {i} of many") for i in ids], DOCS)
    edges = merkle.ranged(docs)
    per = {r.b: r.n for r in edges.filter("not ghost").groupBy("b").agg(F.count("*").alias("n")).collect()}
    assert len(per) >= 4 and max(per.values()) <= 128
    got = {r.doc_id: r.edited_sha256 for r in merkle.fingerprint_pairs(docs).collect()}
    ids.sort()
    for i, j in zip(ids, ids[1:] + ids[:1], strict=True):
        a, b = f"text {i} of many", f"text {j} of many"
        h = len(a) // 2
        assert got[i] == hashlib.sha256((a[: len(a) - h] + b[:h]).encode()).hexdigest()
    odd = spark.createDataFrame([(None, "a b"), (None, None), (4, "same"), (4, "same"), (4, "other")], DOCS)
    assert len(merkle.fingerprint_pairs(odd).collect()) == 5
    assert merkle.fingerprint_pairs(odd.filter("doc_id is null")).count() == 2
